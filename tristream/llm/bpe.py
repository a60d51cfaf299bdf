"""Byte-pair encoding as a streaming transducer with bounded lookahead, and its decoder.

Encoding.  A merge can only be undone for what lies to its left by an earlier
rule that takes its right operand away, that rule by a still earlier one, and
so on.  Following these chains through the merge list gives the number of
symbols past a token's end that can matter: the sufficient lookahead.  A piece
is therefore read in windows; a token is emitted once that many symbols lie
behind it, and dropped from memory.  A boundary that survives all merges splits
the encoding exactly, so windows lose nothing.

Decoding.  Token strings go through a state machine that holds at most the
bytes of one unfinished character.
"""

from __future__ import annotations

import codecs
import functools
import hashlib
import heapq
import json
import unicodedata
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.llm.common import heaps_given_back, lean, sliced

SLICE_CHARS = 1 << 16
MEMO_PIECES, MEMO_LENGTH = 150_000, 48
SHORT = 24


def byte_symbols() -> list[str]:
    """One printable character a byte: Latin-1's printable ones stand for themselves, others follow from 256."""
    own = {*range(33, 127), *range(161, 173), *range(174, 256)}
    out, spare = [], 256
    for b in range(256):
        out.append(chr(b) if b in own else chr(spare))
        spare += b not in own
    return out


#: Letters and numbers of Unicode 16 (first-last, hexadecimal) that this Python's Unicode tables lack.
NEWER = """1C89-1C8A A7CB-A7CD A7D2-A7D2 A7D4-A7D4 A7DA-A7DC 105C0-105F3 10D40-10D65 10D6F-10D85 10EC2-10EC4 11380-11389
1138B-1138B 1138E-1138E 11390-113B5 113B7-113B7 113D1-113D1 113D3-113D3 116D0-116E3 11BC0-11BE0 11BF0-11BF9 13460-143FA
16100-1611D 16130-16139 16D40-16D6C 16D70-16D79 18CFF-18CFF 1CCF0-1CCF9 1E5D0-1E5ED 1E5F0-1E5FA""".split()
#: Capitals newer than these tables (first-last) and how far up or down their small letters are.
NEWER_CAPITALS = (
    (0x1C89, 0x1C89, 1, 1), (0xA7CB, 0xA7CB, 1, -42343), (0xA7CC, 0xA7CE, 2, 1), (0xA7D2, 0xA7D4, 2, 1),
    (0xA7DA, 0xA7DA, 1, 1), (0xA7DC, 0xA7DC, 1, -42561), (0x10D50, 0x10D65, 1, 32), (0x16EA0, 0x16EB8, 1, 27),
)
SMALL = {c: c + by for first, last, step, by in NEWER_CAPITALS for c in range(first, last + 1, step) if chr(c).lower() == chr(c)}


@functools.cache
def misread() -> str:
    """A character class of the code points that the pattern engine takes for letters or numbers but Unicode leaves unassigned.

    Its tables and those of the tokenizers differ there only; the lowest is past Latin-1.
    """
    every = "".join(map(chr, [*range(0xD800), *range(0xE000, 0x110000)]))
    newer = {c for r in NEWER for a, b in [r.split("-")] for c in range(int(a, 16), int(b, 16) + 1)}
    found = [ord(c) for c in regex.findall(r"[\p{L}\p{N}]", every) if unicodedata.category(c) == "Cn" and ord(c) not in newer]
    ranges: list[list[int]] = []
    for c in found:
        if ranges and ranges[-1][1] == c - 1:
            ranges[-1][1] = c
        else:
            ranges.append([c, c])
    return "".join(f"\\U{a:08X}-\\U{b:08X}" for a, b in ranges) or "\\U0010FFFF"


class MergeList:
    """Vocabulary and ranked merges, with the lookahead that they need."""

    def __init__(self, spec: dict):
        model = spec["model"]
        self.ids: dict[str, int] = model["vocab"]
        self.suffix: str = model.get("end_of_word_suffix") or ""
        pairs = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in model["merges"]]
        self.rank = {pair: i for i, pair in enumerate(pairs)}
        self.lookahead = self._sufficient_lookahead(pairs)
        self.window = max(64, 4 * self.lookahead)

    @staticmethod
    def _sufficient_lookahead(pairs: list[tuple[str, str]]) -> int:
        """The most symbols right of a boundary that can decide whether a merge crosses it.

        For a rule (u, v) these are v's own symbols and, past them, what can decide
        an earlier rule whose left operand ends v: v itself or a token on the right
        edge of its derivation.
        """
        right_part: dict[str, str] = {}
        length: dict[str, int] = {}
        furthest: dict[str, int] = {}  # left operand -> reach of the rules seen so far
        most = 0
        for u, v in pairs:
            for x in (u, v):
                length.setdefault(x, 1)
            beyond, token = 0, v
            while token is not None:
                beyond = max(beyond, furthest.get(token, 0))
                token = right_part.get(token)
            reach = length[v] + beyond
            furthest[u] = max(furthest.get(u, 0), reach)
            most = max(most, reach)
            if u + v not in length:
                length[u + v] = length[u] + length[v]
                right_part[u + v] = v
        return most

    def merged(self, symbols: list[str]) -> list[str]:
        """All merges, by rank and then from the left."""
        n = len(symbols)
        if n <= SHORT:
            return self._merged_short(list(symbols))
        parts, after, before = list(symbols), list(range(1, n + 1)), list(range(-1, n - 1))
        rank = self.rank
        queue = [(r, i) for i in range(n - 1) if (r := rank.get((parts[i], parts[i + 1]))) is not None]
        heapq.heapify(queue)
        while queue:
            r, i = heapq.heappop(queue)
            j = after[i]
            if parts[i] is None or j >= n or rank.get((parts[i], parts[j])) != r:
                continue
            parts[i] += parts[j]
            parts[j] = None
            after[i] = after[j]
            if after[j] < n:
                before[after[j]] = i
                if (s := rank.get((parts[i], parts[after[i]]))) is not None:
                    heapq.heappush(queue, (s, i))
            if before[i] >= 0 and (s := rank.get((parts[before[i]], parts[i]))) is not None:
                heapq.heappush(queue, (s, before[i]))
        return [x for x in parts if x is not None]

    def _merged_short(self, parts: list[str]) -> list[str]:
        """The same for a few symbols, without a queue."""
        get, never = self.rank.get, len(self.rank)
        ranks = [get(pair, never) for pair in zip(parts, parts[1:])]  # noqa: B905
        while ranks and (low := min(ranks)) < never:
            i = ranks.index(low)
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
            del ranks[i]
            if i:
                ranks[i - 1] = get((parts[i - 1], parts[i]), never)
            if i < len(ranks):
                ranks[i] = get((parts[i], parts[i + 1]), never)
        return parts

    def stream(self, symbols: Iterator[str]) -> Iterator[str]:
        """Tokens of one piece, emitted as soon as they are stable; memory is one window."""
        held: list[str] = []
        for symbol in symbols:
            held.append(symbol)
            if len(held) >= self.window:
                done = 0
                for token in self.merged(held):
                    size = self._symbols_in(token)
                    if done + size > len(held) - self.lookahead:
                        break
                    yield token
                    done += size
                del held[:done]
        yield from self.merged(held)

    def _symbols_in(self, token: str) -> int:
        return len(token) - len(self.suffix) if self.suffix and token.endswith(self.suffix) else len(token)


class Detokenizer:
    """Text from tokens, one at a time.

    Tokenizers without a decoder give their token strings, separated by a space.
    Byte-level ones go back to bytes, and a character is emitted once all its
    bytes are there; broken sequences become U+FFFD.
    """

    def __init__(self, spec: dict):
        kind = (spec.get("decoder") or {}).get("type")
        if kind not in (None, "ByteLevel"):
            raise ValueError(f"no decoder for {kind}")
        self.raw = kind is None
        self.byte_of = {c: b for b, c in enumerate(byte_symbols())}
        self.reset()

    def reset(self) -> None:
        self.began = False
        self.utf8 = codecs.getincrementaldecoder("utf-8")("replace")

    def feed(self, token: str) -> str:
        if self.raw:
            text = f" {token}" if self.began else token
            self.began = True
            return text
        if all(c in self.byte_of for c in token):
            return self.utf8.decode(bytes(self.byte_of[c] for c in token))
        return self.utf8.decode(b"", True) + token

    def feed_all(self, tokens: list[str]) -> str:
        if self.raw and tokens:
            lead, self.began = (" " if self.began else ""), True
            return lead + " ".join(tokens)
        return "".join([self.feed(t) for t in tokens])

    def finish(self) -> str:
        return "" if self.raw else self.utf8.decode(b"", True)


def _latin(text: str) -> bool:
    """Whether all characters are in Latin-1, below every code point that needs care; as fast as copying."""
    try:
        text.encode("latin-1")
    except UnicodeEncodeError:
        return False
    return True


class Codec:
    """Normalise, split, encode and decode as the tokenizer file says."""

    def __init__(self, spec_text: str, odd: str | None = None):
        spec = json.loads(spec_text)
        self.merges = MergeList(spec)
        spec["model"].pop("merges")
        self.text_of = {i: t for t, i in self.merges.ids.items()}
        added = {x["content"]: x["id"] for x in spec.get("added_tokens", [])}
        self.added = added
        self.text_of.update({i: t for t, i in added.items()})
        self.added_at = regex.compile("|".join(map(regex.escape, sorted(added, key=len, reverse=True)))) if added else None
        steps = spec.get("normalizer") or {}
        kinds = [x["type"] for x in steps.get("normalizers", [steps] if steps else [])]
        self.nfc, self.lower = "NFC" in kinds, "Lowercase" in kinds
        pre = spec.get("pre_tokenizer") or {}
        pres = pre.get("pretokenizers", [pre])
        split = next((x for x in pres if x["type"] == "Split"), None)
        level = next((x for x in pres if x["type"] == "ByteLevel"), {})
        own = r"'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"
        self.keeps_space = split is None and level.get("use_regex", True)
        # White space as the tokenizer's own pattern engine has it; not U+001C to U+001F
        pattern = (split["pattern"]["Regex"] if split else own).replace(r"\s", r"\p{White_Space}").replace(r"\S", r"\P{White_Space}")
        self.pieces = regex.compile(pattern)
        odd = misread() if odd is None else odd
        self.odd = regex.compile(f"[{odd}]")
        self.newer_capital = regex.compile("[" + "".join(map(chr, SMALL)) + "]") if SMALL else regex.compile("(?!)")
        strict = pattern
        for kind in (r"\p{L}", r"\p{N}"):
            strict = strict.replace(kind, f"[{kind}--[{odd}]]")
        self.strict_pieces = regex.compile(strict, regex.V1)
        self.symbol = byte_symbols()
        #: Ids of pieces seen, as decimal text; tokens by that text.
        self.memo: dict[str, str] = {}
        self.token_of = {str(i): t for i, t in self.text_of.items()}
        self.detok = Detokenizer(spec)

    def _normal(self, text: str) -> str:
        if self.nfc:
            text = unicodedata.normalize("NFC", text)
        if self.lower:  # letter by letter: no final sigma
            text = text.replace("Σ", "σ").lower()
            if not _latin(text) and self.newer_capital.search(text):
                text = text.translate(SMALL)
        return text

    def _slices(self, text: str) -> Iterator[str]:
        """Slices that end after white space, which no piece crosses; whole texts where pieces keep their spaces."""
        if self.keeps_space or len(text) <= SLICE_CHARS:
            yield text
            return
        at = 0
        while at < len(text):
            end = at + SLICE_CHARS
            while end < len(text) and text[end - 1] not in " \n\t\r":
                end += 1
            yield text[at:end]
            at = end

    def tokens(self, piece: str) -> Iterable[str]:
        data = piece.encode("utf-8", "surrogatepass")
        last = len(data) - 1
        suffix, symbol = self.merges.suffix, self.symbol
        if last < SHORT:  # no longer than any window
            symbols = [symbol[b] for b in data]
            symbols[-1] += suffix
            return self.merges.merged(symbols)
        return self.merges.stream(symbol[b] + suffix if i == last else symbol[b] for i, b in enumerate(data))

    def _parts(self, text: str) -> Iterator[tuple[str, bool]]:
        at = 0
        if self.added_at:
            for m in self.added_at.finditer(text):
                yield text[at : m.start()], False
                yield m.group(), True
                at = m.end()
        yield text[at:], False

    def piece_lists(self, text: str) -> Iterator[tuple[list[str], bool]]:
        for part, special in self._parts(text):
            if special:
                yield [part], True
            elif part:
                for chunk in self._slices(part):
                    chunk = self._normal(chunk)
                    if found := self._split(chunk):
                        yield found, False

    def _split(self, chunk: str) -> list[str]:
        strict = not _latin(chunk) and self.odd.search(chunk)
        return (self.strict_pieces if strict else self.pieces).findall(chunk)

    def encode(self, text: str | None) -> list[int]:
        ids, of = [], self.merges.ids
        for found, special in self.piece_lists(text or ""):
            if special:
                ids.append(self.added[found[0]])
            else:
                for piece in found:
                    ids.extend(of[t] for t in self.tokens(piece) if t in of)
        return ids

    def decode(self, ids: list[int]) -> str:
        self.detok.reset()
        return "".join([self.detok.feed(self.text_of[i]) for i in ids if i in self.text_of]) + self.detok.finish()

    def _remember(self, piece: str) -> str:
        ids = " ".join([str(self.merges.ids[t]) for t in self.tokens(piece) if t in self.merges.ids])
        if len(piece) <= MEMO_LENGTH:
            if len(self.memo) >= MEMO_PIECES:
                self.memo.clear()
            self.memo[piece] = ids
        return ids

    def remembered(self, text: str) -> list[int]:
        """`encode`, by way of the memo of pieces."""
        ids, memo = [], self.memo
        for found, special in self.piece_lists(text):
            if special:
                ids.append(self.added[found[0]])
            else:
                for piece in found:
                    ids += map(int, (memo[piece] if piece in memo else self._remember(piece)).split())
        return ids

    def digests(self, text: str | None) -> tuple[int, str, str]:
        """(tokens, SHA-256 of the ids, SHA-256 of the text decoded from them), fed slice by slice."""
        of_ids, of_text, n = hashlib.sha256(), hashlib.sha256(), 0
        memo, token_of, detok = self.memo, self.token_of, self.detok
        detok.reset()
        for found, special in self.piece_lists(text or ""):
            if special:
                parts = [str(self.added[found[0]])]
            else:
                parts = [memo[x] if x in memo else self._remember(x) for x in found]
            ids = " ".join(filter(None, parts))
            if not ids:
                continue
            tokens = [token_of[i] for i in ids.split(" ")]
            of_ids.update((" " + ids if n else ids).encode())
            of_text.update(detok.feed_all(tokens).encode("utf-8", "surrogatepass"))
            n += len(tokens)
        of_text.update(detok.finish().encode("utf-8", "surrogatepass"))
        return n, of_ids.hexdigest(), of_text.hexdigest()


def tokenizer_text(path: str | None = None) -> str:
    """The tokenizer file, read by the driver (2 MB) and sent to executors."""
    if path is None:
        from tristream import _tokenizer_assets

        path = _tokenizer_assets.path("word_bpe_49k.json")
    with open(path, encoding="utf-8") as f:
        return f.read()


def _map(docs: DataFrame, path: str | None, schema: str, columns: list[str], make) -> DataFrame:
    spec = docs.sparkSession.sparkContext.broadcast((tokenizer_text(path), misread()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec(*spec.value)
        for batch in sliced(batches):
            rows = [make(codec, i, t) for i, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)]
            values = list(zip(*rows, strict=True)) or [()] * len(columns)
            yield pa.RecordBatch.from_arrays([pa.array(v, KINDS[c]) for v, c in zip(values, columns, strict=True)], columns)

    return docs.mapInArrow(run, schema)


KINDS = {
    "doc_id": pa.int64(), "n_tokens": pa.int64(), "ids_sha256": pa.string(), "decoded_sha256": pa.string(),
    "ids": pa.list_(pa.int32()), "text": pa.string(),
}


def _id_and(docs: DataFrame, doc_id: str, column: str) -> DataFrame:
    return docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(column).alias("value"))


def encode_documents(docs: DataFrame, path: str | None = None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, ids, n_tokens) of every whole text; null counts as empty; other columns are not read."""

    def make(codec: Codec, i, t):
        ids = codec.encode(t)
        return i, ids, len(ids)

    return _map(_id_and(docs, doc_id, text), path, "doc_id long, ids array<int>, n_tokens long", ["doc_id", "ids", "n_tokens"], make)


def decode_documents(encoded: DataFrame, path: str | None = None, doc_id: str = "doc_id", ids: str = "ids") -> DataFrame:
    """(doc_id, text) from token ids; null ids give an empty text, unknown ids are skipped."""
    return _map(
        _id_and(encoded, doc_id, ids), path, "doc_id long, text string", ["doc_id", "text"], lambda codec, i, x: (i, codec.decode(x or []))
    )


def encode_decode_digests(docs: DataFrame, path: str | None = None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_tokens, ids_sha256, decoded_sha256), one row per input row in one pass.

    A null text counts as empty: 0 tokens and the digest of nothing.
    """
    columns = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
    schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    return _map(_id_and(docs, doc_id, text), path, schema, columns, lambda codec, i, t: (i, *codec.digests(t)))


def op3_bpe_round_trip(spark, sf_dir: str) -> DataFrame:
    """Digests of the encoding and decoding of every document."""
    return encode_decode_digests(spark.read.parquet(f"{sf_dir}/documents.parquet"))


def stage_encode(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: (doc_id, source, n_tokens, ids, same) of what the pipeline kept, one row per input row.

    ids are the token ids of the whole text; same tells whether they decode to it, which a normalising tokenizer need not do.
    A null text has no ids.
    """
    heaps_given_back(spark)
    spec = spark.sparkContext.broadcast((tokenizer_text(), misread()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codec = Codec(*spec.value)
        for batch in sliced(batches, 100):
            ids, same = [], []
            for text in batch.column(2):
                text = text.as_py() or ""
                found = codec.remembered(text)
                same.append(codec.decode(found) == text)
                ids.append(np.array(found, np.int32))
            columns = [batch.column(0), batch.column(1), pa.array([len(x) for x in ids], pa.int64()), pa.array(ids, pa.list_(pa.int32())), pa.array(same)]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "source", "n_tokens", "ids", "same"])

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "source", "text")
    return rows.mapInArrow(lean(run), "doc_id long, source string, n_tokens long, ids array<int>, same boolean")
