"""Oracle SQL for DuckDB, put together from common table expressions."""

from __future__ import annotations

HASH = "CAST('0x' || substr(md5({key}), 1, 15) AS BIGINT)"


def hash_sql(seed, *parts: str) -> str:
    return HASH.format(key=" || ':' || ".join([f"'{seed}'" if isinstance(seed, int) else f"({seed})", *parts]))


def level_sql(rank: str, offset: int = 1) -> str:
    return f"(60 + {offset} - CASE WHEN {rank} = 0 THEN 0 ELSE length(bin({rank})) END)"


def gamma_sql(c: str, n: str, j: int = 3) -> str:
    return " * ".join(f"(({c} - {i}) / ({n} - {i}))" for i in range(j))


def class_sql(ab: str, ac: str, bc: str) -> str:
    mutual = f"(({ab} = 3)::INT + ({ac} = 3)::INT + ({bc} = 3)::INT)"
    return (
        f"CASE WHEN {mutual} = 3 THEN 7 WHEN {mutual} = 2 THEN 6 "
        f"WHEN {ab} = 3 THEN CASE WHEN {ac} = 2 AND {bc} = 2 THEN 3 WHEN {ac} = 1 AND {bc} = 1 THEN 5 ELSE 4 END "
        f"WHEN {ac} = 3 THEN CASE WHEN {ab} = 2 AND {bc} = 1 THEN 3 WHEN {ab} = 1 AND {bc} = 2 THEN 5 ELSE 4 END "
        f"WHEN {bc} = 3 THEN CASE WHEN {ab} = 1 AND {ac} = 1 THEN 3 WHEN {ab} = 2 AND {ac} = 2 THEN 5 ELSE 4 END "
        f"WHEN {ab} = {bc} AND {ab} <> {ac} THEN 1 ELSE 2 END"
    )


CLASS_TABLE = "(VALUES (1, 'cycle'), (2, 'transitive'), (3, 'mutual_fed'), (4, 'mutual_through'), (5, 'mutual_shared_target'), (6, 'two_mutual'), (7, 'all_mutual')) AS classes(class_id, class_name)"
RUNNING = "ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW"
BEFORE = "ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING"


def _line_pairs(column: str) -> str:
    return f"""
SELECT row_number() OVER (ORDER BY x.l_orderkey, x.l_linenumber, y.l_linenumber, x.l_partkey, y.l_partkey, x.l_suppkey, y.l_suppkey) AS t, x.{column} AS src, y.{column} AS dst
FROM lineitem x JOIN lineitem y ON x.l_orderkey = y.l_orderkey AND x.l_linenumber < y.l_linenumber"""


STREAMS = {
    "event": """
SELECT row_number() OVER (ORDER BY ts, event_id) AS t, ts, src, dst FROM (
  SELECT event_id, ts, user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL""",
    "event_type": """
SELECT row_number() OVER (ORDER BY ts, event_id) AS t, ts, src, dst FROM (
  SELECT event_id, ts, user_id AS src, lead(user_id) OVER (PARTITION BY event_type ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL""",
    "part": _line_pairs("l_partkey"),
    "supp": _line_pairs("l_suppkey"),
    "knn": """
SELECT row_number() OVER (ORDER BY src, nth) AS t, src, dst FROM (
  SELECT x.vec_id AS src, y.vec_id AS dst, row_number() OVER (PARTITION BY x.vec_id
    ORDER BY round(list_cosine_similarity(CAST(x.embedding AS DOUBLE[]), CAST(y.embedding AS DOUBLE[])), 9) DESC, y.vec_id) AS nth
  FROM embeddings x JOIN embeddings y ON x.vec_id <> y.vec_id) WHERE nth <= 8""",
    "bigram": f"""
SELECT row_number() OVER (ORDER BY conv_id, turn, role, txt, i) AS t, {HASH.format(key='w[i + 1]')} AS src, {HASH.format(key='w[i + 2]')} AS dst
FROM (SELECT conv_id, turn, role, txt, w, unnest(range(0, len(w) - 1)) AS i
      FROM (SELECT conv_id, turn, role, lower(text) AS txt, regexp_extract_all(lower(text), '[a-z0-9_]+') AS w FROM conversations))""",
    "docline": """
SELECT row_number() OVER (ORDER BY x.doc_id, y.doc_id, x.line) AS t, x.doc_id AS src, y.doc_id AS dst
FROM dl x JOIN dl y ON x.line = y.line AND x.doc_id < y.doc_id""",
    "bipart": """
SELECT row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey * 2, l_suppkey * 2 + 1) AS t, l_partkey * 2 AS src, l_suppkey * 2 + 1 AS dst FROM lineitem""",
    "custsupp": """
SELECT row_number() OVER (ORDER BY l_orderkey, l_linenumber, o_custkey * 2, l_suppkey * 2 + 1) AS t, o_custkey * 2 AS src, l_suppkey * 2 + 1 AS dst
FROM lineitem JOIN orders ON l_orderkey = o_orderkey""",
}
DOCLINES = """
SELECT doc_id, line FROM (SELECT DISTINCT doc_id, md5(line) AS line FROM (
    SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) > 20)
QUALIFY count(*) OVER (PARTITION BY line) BETWEEN 2 AND 50"""


class Sql:
    """A chain of named tables; each method adds one and returns self."""

    def __init__(self):
        self.parts: list[tuple[str, str]] = []

    def add(self, name: str, sql: str) -> Sql:
        self.parts.append((name, sql))
        return self

    def done(self, select: str) -> str:
        head = ",\n".join(f"{n} AS ({s})" for n, s in self.parts)
        return f"WITH {head}\n{select}" if head else select

    def arrivals(self, stream: str, name: str = "arr") -> Sql:
        if stream == "docline":
            self.add("dl", DOCLINES)
        return self.add(name, STREAMS[stream])

    def facts(self, name: str = "facts", arr: str = "arr") -> Sql:
        return self.add(name, f"""
SELECT least(src, dst) AS lo, greatest(src, dst) AS hi, min(t) AS t_first, max(t) AS t_last,
       min(CASE WHEN src < dst THEN t END) AS t_fwd, min(CASE WHEN src > dst THEN t END) AS t_bwd,
       bit_or(CASE WHEN src < dst THEN 1 ELSE 2 END)::INT AS label, count(*) AS multiplicity
FROM {arr} WHERE src <> dst GROUP BY 1, 2""")  # fmt: skip

    def hashed(self, k: int, name: str = "h", facts: str = "facts", seed: int = 0, offset: int = 1) -> Sql:
        rank = hash_sql(1 + 2 * seed, "lo", "hi")
        return self.add(name, f"SELECT *, {level_sql('rank', offset)} AS level FROM (SELECT *, {rank} AS rank, {hash_sql(2 + 2 * seed, 'lo', 'hi')} % {k} AS bucket FROM {facts})")

    def hashed_seeds(self, k: int, seeds: int, name: str = "h", facts: str = "facts", offset: int = 1) -> Sql:
        rank, bucket = hash_sql("seed * 2 + 1", "lo", "hi"), hash_sql("seed * 2 + 2", "lo", "hi")
        return self.add(name, f"SELECT *, {level_sql('rank', offset)} AS level FROM (SELECT *, {rank} AS rank, {bucket} % {k} AS bucket FROM {facts}, range({seeds}) AS r(seed))")

    def timeline(self, name: str = "tl", h: str = "h", by: str = "", offset: int = 1) -> Sql:
        by = f"{by}, " if by else ""
        return self.add(name, f"""
SELECT {by}bucket, lo, hi, rank, prev_rank, level, CASE WHEN prev_rank IS NULL THEN 0 ELSE {level_sql('prev_rank', offset)} END AS prev_level,
       t_first AS t_in, lead(t_first) OVER (PARTITION BY {by}bucket ORDER BY t_first) AS t_out, t_fwd, t_bwd
FROM (SELECT *, min(rank) OVER (PARTITION BY {by}bucket ORDER BY t_first {BEFORE}) AS prev_rank FROM {h})
WHERE prev_rank IS NULL OR rank < prev_rank""")  # fmt: skip

    def log(self, k: int, name: str = "lg", tl: str = "tl", by: str = "") -> Sql:
        part, by = (f"PARTITION BY {by} ", f"{by}, ") if by else ("", "")
        self.add(f"{name}_q", f"""
SELECT {by}t_in AS t, 1 + coalesce(sum((pow(2.0, -level) - pow(2.0, -prev_level)) / {k}) OVER ({part}ORDER BY t_in {BEFORE}), 0) AS q_before
FROM {tl} WHERE level > prev_level""")  # fmt: skip
        return self.add(name, f"SELECT {by}t, q_before, sum(1 / q_before) OVER ({part}ORDER BY t {RUNNING}) AS n_hat FROM {name}_q")

    def sample(self, name: str = "s", h: str = "h", by: str = "") -> Sql:
        by = f"{by}, " if by else ""
        return self.add(name, f"SELECT * FROM {h} QUALIFY row_number() OVER (PARTITION BY {by}bucket ORDER BY rank) = 1")

    def triangles(self, edges: str, name: str = "tri", payload: tuple = (), by: str = "") -> Sql:
        cols = "".join(f", e1.{p} AS ab_{p}, e2.{p} AS ac_{p}, e3.{p} AS bc_{p}" for p in payload)
        b = f"e1.{by}, " if by else ""
        on2, on3 = (f" AND e1.{by} = e2.{by}", f" AND e1.{by} = e3.{by}") if by else ("", "")
        return self.add(name, f"""
SELECT {b}e1.lo AS a, e1.hi AS b, e2.hi AS c{cols} FROM {edges} e1 JOIN {edges} e2 ON e1.lo = e2.lo AND e1.hi < e2.hi{on2}
JOIN {edges} e3 ON e3.lo = e1.hi AND e3.hi = e2.hi{on3}""")  # fmt: skip

    def alive(self, edges: str, name: str = "al", payload: tuple = (), by: str = "") -> Sql:
        self.triangles(edges, f"{name}_t", ("t_in", "t_out", *payload), by)
        return self.add(name, f"""
SELECT * FROM (SELECT *, greatest(ab_t_in, ac_t_in, bc_t_in) AS t_open, least(ab_t_out, ac_t_out, bc_t_out) AS t_close FROM {name}_t)
WHERE t_close IS NULL OR t_open < t_close""")  # fmt: skip

    def counter(self, spans: str, name: str = "phi", by: str = "", out: str = "phi") -> Sql:
        part, by = (f"PARTITION BY {by} ", f"{by}, ") if by else ("", "")
        return self.add(name, f"""
SELECT {by}t, (sum(d) OVER ({part}ORDER BY t {RUNNING}))::BIGINT AS {out} FROM (
  SELECT {by}t, sum(d) AS d FROM (SELECT {by}t_open AS t, 1 AS d FROM {spans} UNION ALL SELECT {by}t_close, -1 FROM {spans} WHERE t_close IS NOT NULL)
  GROUP BY {by}t HAVING sum(d) <> 0)""")  # fmt: skip

    def nonempty(self, name: str = "ne", tl: str = "tl", by: str = "") -> Sql:
        part, by = (f"PARTITION BY {by} ", f"{by}, ") if by else ("", "")
        return self.add(name, f"SELECT {by}t_in AS t, count(*) OVER ({part}ORDER BY t_in {RUNNING}) AS nonempty FROM {tl} WHERE prev_rank IS NULL")

    def scale(self, name: str = "curve", phi: str = "phi", log: str = "lg", ne: str = "ne", by: str = "") -> Sql:
        part, by = (f"PARTITION BY {by} ", f"{by}, ") if by else ("", "")
        self.add(f"{name}_p", f"""
SELECT {by}t, max(phi) AS phi, max(n_hat) AS n_hat, max(nonempty) AS nonempty FROM (
  SELECT {by}t, phi, NULL AS n_hat, NULL AS nonempty FROM {phi} UNION ALL SELECT {by}t, NULL, n_hat, NULL FROM {log} UNION ALL SELECT {by}t, NULL, NULL, nonempty FROM {ne})
GROUP BY {by}t""")  # fmt: skip
        filled = ", ".join(f"coalesce(last_value({c} IGNORE NULLS) OVER ({part}ORDER BY t {RUNNING}), 0) AS {c}" for c in ("phi", "nonempty", "n_hat"))
        self.add(f"{name}_f", f"SELECT {by}t, {filled} FROM {name}_p")
        return self.add(name, f"SELECT *, {scaled_sql()} AS tau_hat FROM {name}_f")

    def curve(self, k: int, seed: int = 0) -> Sql:
        """Everything of task 1 over `arr`."""
        return self.facts().hashed(k, seed=seed).timeline().log(k).alive("tl").counter("al").nonempty().scale()

    def truth(self, name: str = "truth") -> Sql:
        self.add("ex", "SELECT lo, hi, t_fwd, t_bwd, t_first AS t_in, NULL::BIGINT AS t_out FROM facts")
        self.alive("ex", "ext", ())
        self.counter("ext", f"{name}_c", out="tau")
        return self.add(name, f"SELECT t, tau FROM {name}_c")

    def directed_spans(self, edges: str, name: str = "sp") -> Sql:
        self.alive(edges, f"{name}_a", ("t_fwd", "t_bwd"))
        flips = [f"CASE WHEN {s}_t_fwd IS NOT NULL AND {s}_t_bwd IS NOT NULL THEN greatest({s}_t_fwd, {s}_t_bwd) END" for s in ("ab", "ac", "bc")]
        self.add(f"{name}_b", f"SELECT *, row_number() OVER () AS rid FROM {name}_a")
        points = " UNION ".join([f"SELECT rid, t_open AS s FROM {name}_b", *[f"SELECT rid, {f} AS s FROM {name}_b WHERE {f} > t_open AND (t_close IS NULL OR {f} < t_close)" for f in flips]])
        self.add(f"{name}_p", points)
        lab = {s: f"CASE WHEN coalesce({s}_t_fwd <= s, false) AND coalesce({s}_t_bwd <= s, false) THEN 3 WHEN coalesce({s}_t_fwd <= s, false) THEN 1 ELSE 2 END" for s in ("ab", "ac", "bc")}
        self.add(f"{name}_l", f"SELECT p.s AS t_open, coalesce(lead(p.s) OVER (PARTITION BY p.rid ORDER BY p.s), b.t_close) AS t_close, {lab['ab']} AS ab, {lab['ac']} AS ac, {lab['bc']} AS bc FROM {name}_p p JOIN {name}_b b ON p.rid = b.rid")
        return self.add(name, f"SELECT t_open, t_close, {class_sql('ab', 'ac', 'bc')} AS class_id FROM {name}_l")


def scaled_sql(phi: str = "phi", c: str = "nonempty", n: str = "n_hat") -> str:
    top = f"greatest({n}, {c}::DOUBLE)"
    return f"CASE WHEN {phi} <= 0 OR {c} < 3 THEN 0.0::DOUBLE ELSE {phi} / ({gamma_sql(f'{c}::DOUBLE', top)}) END"


def mape_sql(curve: str, truth: str, t_max: str, by: str = "") -> str:
    """SELECT of (mape, steps, skipped) from curves (t, tau_hat) and (t, tau)."""
    part, b = (f"PARTITION BY {by} ", f"{by}, ") if by else ("", "")
    truth_rows = f"SELECT s.{by}, t, NULL, tau FROM {truth}, (SELECT DISTINCT {by} FROM {curve}) s" if by else f"SELECT t, NULL, tau FROM {truth}"
    return f"""
SELECT {b}sum(CASE WHEN tau > 0 THEN len * abs(tau - tau_hat) / tau END) / sum(CASE WHEN tau > 0 THEN len END) AS mape,
       coalesce(sum(CASE WHEN tau > 0 THEN len END), 0)::BIGINT AS steps,
       (max(t_max) - coalesce(sum(CASE WHEN tau > 0 THEN len END), 0))::BIGINT AS skipped
FROM (SELECT {b}t, coalesce(lead(t) OVER ({part}ORDER BY t), t_max + 1) - t AS len, t_max,
             coalesce(last_value(tau IGNORE NULLS) OVER ({part}ORDER BY t {RUNNING}), 0) AS tau,
             coalesce(last_value(tau_hat IGNORE NULLS) OVER ({part}ORDER BY t {RUNNING}), 0) AS tau_hat
      FROM (SELECT {b}t, max(tau_hat) AS tau_hat, max(tau) AS tau FROM (SELECT {b}t, tau_hat, NULL AS tau FROM {curve} UNION ALL {truth_rows}) GROUP BY {b}t), ({t_max}))
{f'GROUP BY {by}' if by else ''}"""  # fmt: skip
