"""Toxicity by gradient-boosted trees over dense text features, with isotonic calibration.

Features are rates over the whole text: lexicon densities, second-person pronouns
near lexicon words, capitals, punctuation and obfuscation.  One lexicon is fixed;
the other is learned from the words of labelled training documents; what calibrates a fold is learned without it.  Nothing but
the text enters a score.
"""

from __future__ import annotations

import functools
import math
import re
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.llm.boosting import BoostedTrees, Isotonic
from tristream.llm.common import WORD, given_back, labelled_sample, lean, sliced

#: Common insults, and second-person pronouns, of four languages.
INSULTS = frozenset(
    """idiot idiots moron morons stupid dumb fool loser losers clown clowns trash garbage scum filth pathetic
    worthless disgusting jerk creep freak liar pig vermin coward imbecile retard bastard bitch asshole shit fuck
    fucking damn crap hate kill die ugly
    idiote imbécile débile crétin connard salaud merde ordure minable
    idioten dummkopf arschloch scheiße abschaum trottel widerlich
    idiota imbécil estúpido basura mierda cabrón asqueroso payaso""".split()
)
SECOND_PERSON = frozenset(
    """you your yours yourself u ur ya tu te toi ton ta tes vous votre vos du dich dir dein deine deinen ihr euch
    euer eure ti tú usted ustedes vosotros""".split()
)
LEET = str.maketrans("0134578@$!", "oieastbasi")
OBFUSCATED = re.compile(r"\b(?=\w*[^\W\d_])(?=[\w@$!]*[\d@$!])[\w@$!]{3,24}\b")
SPACED = re.compile(r"\b(?:[^\W\d_][ .*_-]){3,12}[^\W\d_]\b")
STRETCHED = re.compile(r"([^\W\d_])\1{3,}")
NEAR_WORDS = 4
MAX_TRAIN, FOLDS, REJECT = 50_000, 5, 0.7
LEAST_Z, LEAST_ODDS, LEAST_DOCS = 6, 1.5, 3
NAMES = (
    "fixed_density", "fixed_hits", "learned_density", "learned_hits", "learned_weight", "learned_top", "learned_kinds",
    "pronoun_density", "near_density", "near_share", "capital_share", "shouted_share", "exclaimed", "asked",
    "punctuation", "symbols", "obfuscated", "unmasked", "spaced", "stretched", "words",
)

#: The features that the learned lexicon enters.
DEPENDENT = ("learned_density", "learned_hits", "learned_weight", "learned_top", "learned_kinds", "near_density", "near_share", "unmasked", "spaced")
_DEPENDENT = [NAMES.index(n) for n in DEPENDENT]

_CLASS = np.zeros(256, np.int64)
_CLASS[[ord(c) for c in "ABCDEFGHIJKLMNOPQRSTUVWXYZ"]] = 1
_CLASS[[ord(c) for c in "abcdefghijklmnopqrstuvwxyz"]] = 2
_CLASS[ord("!")], _CLASS[ord("?")] = 3, 4
_CLASS[[ord(c) for c in ".,;:'\"()-"]] = 5
_CLASS[[ord(c) for c in "#$%&*+/<=>@[\\]^_`{|}~"]] = 6


class Reading:
    """A whole text, read once; `features` goes with a learned lexicon."""

    def __init__(self, text: str | None):
        self.text = text or ""
        self.lower = self.text.lower()
        self.words = WORD.findall(self.lower)
        self.counts = Counter(self.words)
        self.fixed = sum(self.counts[w] for w in INSULTS & self.counts.keys())
        self.pronouns = sum(self.counts[w] for w in SECOND_PERSON & self.counts.keys())
        self.at = np.array([i for i, w in enumerate(self.words) if w in SECOND_PERSON]) if self.pronouns else None
        self.raw = OBFUSCATED.findall(self.lower) if any(c in self.lower for c in "0123456789@$!") else []
        self.masked = [m.rstrip("!").translate(LEET) for m in self.raw]
        self.spaced = [re.sub(r"[ .*_-]", "", m) for m in SPACED.findall(self.lower)]

    def features(self, learned: dict[str, float]) -> list[float]:
        """The NAMES; all 0 for a text without words."""
        n = len(self.words)
        if not n:
            return [0.0] * len(NAMES)
        hits = learned.keys() & self.counts.keys()
        n_learned = sum(self.counts[w] for w in hits)
        weight = sum(learned[w] * self.counts[w] for w in sorted(hits))
        near = 0
        if self.pronouns and (self.fixed or n_learned):
            for i, w in enumerate(self.words):
                if w in INSULTS or w in learned:
                    j = np.searchsorted(self.at, i - NEAR_WORDS)
                    near += bool(j < len(self.at) and self.at[j] <= i + NEAR_WORDS)
        unmasked = sum(plain != m and (plain in INSULTS or plain in learned) for m, plain in zip(self.raw, self.masked, strict=True))
        spaced = sum(x in INSULTS or x in learned for x in self.spaced)
        kind, shouted, stretched = self.shape
        chars, total = len(self.text), self.fixed + n_learned
        return [
            self.fixed / n, math.log1p(self.fixed), n_learned / n, math.log1p(n_learned), weight / n,
            max((learned[w] for w in hits), default=0.0), float(len(hits)),
            self.pronouns / n, near / n, near / total if total else 0.0,
            kind[1] / max(1, kind[1] + kind[2]), shouted / n, kind[3] / chars, kind[4] / chars, kind[5] / chars, kind[6] / chars,
            len(self.masked) / n, unmasked / n, spaced / n, stretched / n, math.log1p(n),
        ]

    @functools.cached_property
    def shape(self) -> tuple:
        """Bytes by class, shouted words, stretched letters."""
        kind = np.bincount(_CLASS[np.frombuffer(self.text.encode("utf-8", "surrogatepass"), np.uint8)], minlength=7)
        shouted = sum(c for w, c in Counter(WORD.findall(self.text)).items() if len(w) > 1 and w.isupper())
        return kind, shouted, sum(1 for _ in STRETCHED.finditer(self.lower))


def features(text: str | None, learned: dict[str, float]) -> list[float]:
    """The NAMES of a whole text; all 0 for an empty or null one."""
    return Reading(text).features(learned)


def _word_counts(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(word, fold, toxic, clean): documents of a fold that hold the word; partial counts, as few words at a time are held."""
    counts: list[tuple[Counter, Counter]] = [(Counter(), Counter()) for _ in range(FOLDS)]
    most = 100_000

    def out() -> Iterator[pa.RecordBatch]:
        for fold, sides in enumerate(counts):
            for side, found in enumerate(sides):
                n, none = pa.array(list(found.values()), pa.int64()), pa.array([0] * len(found), pa.int64())
                columns = [pa.array(list(found), pa.string()), pa.array([fold] * len(found), pa.int32()), n if side else none, none if side else n]
                yield pa.RecordBatch.from_arrays(columns, ["word", "fold", "toxic", "clean"])
                found.clear()

    for batch in sliced(batches):
        for text, label, fold in zip(*(batch.column(i).to_pylist() for i in range(3)), strict=True):
            counts[fold][int(label > 0)].update(set(WORD.findall((text or "").lower())))
            if sum(len(c) for sides in counts for c in sides) > most:
                yield from out()
    yield from out()


def learn_lexicons(sample: DataFrame) -> list[dict[str, float]]:
    """Words far likelier in toxic documents, with their log-odds: from all of the sample, then without each fold in turn.

    How many words pass is bounded by the sample: each is in LEAST_DOCS toxic documents and stands out by LEAST_Z.
    """
    totals = sample.groupBy("fold").agg(F.sum((F.col("label") > 0).cast("int")).alias("toxic"), F.sum((F.col("label") <= 0).cast("int")).alias("clean")).collect()
    sizes = [tuple(sum(r[c] for r in totals if r.fold != without) for c in ("toxic", "clean")) for without in (-1, *range(FOLDS))]
    counts = sample.select("text", "label", "fold").mapInArrow(lean(_word_counts), "word string, fold int, toxic long, clean long")
    part = lambda c, f: F.coalesce(F.sum(F.when(F.col("fold") != f, F.col(c))), F.lit(0))
    sums = [F.struct(F.lit(i).alias("i"), part("toxic", f).alias("toxic"), part("clean", f).alias("clean")) for i, f in enumerate((-1, *range(FOLDS)))]
    counts = counts.groupBy("word").agg(F.array(*sums).alias("sums")).select("word", F.inline("sums")).where(F.col("toxic") >= LEAST_DOCS)
    table = F.array(*[F.struct(F.lit(float(a)).alias("n1"), F.lit(float(b)).alias("n0")) for a, b in sizes])
    counts = counts.withColumn("n", F.element_at(table, F.col("i") + 1)).where("n.n1 > 0 AND n.n0 > 0")
    n1, n0 = F.col("n.n1"), F.col("n.n0")
    p1, p0, pooled = F.col("toxic") / n1, F.col("clean") / n0, (F.col("toxic") + F.col("clean")) / (n1 + n0)
    z = (p1 - p0) / F.sqrt(pooled * (1 - pooled) * (1 / n1 + 1 / n0) + 1e-12)
    odds = F.log(((F.col("toxic") + 0.5) / (n1 + 1)) / ((F.col("clean") + 0.5) / (n0 + 1)))
    out: list[dict[str, float]] = [{} for _ in sizes]
    for r in counts.select("i", "word", z.alias("z"), odds.alias("odds")).where((F.col("z") > LEAST_Z) & (F.col("odds") > LEAST_ODDS)).orderBy("i", "word").collect():
        out[r.i][r.word] = r.odds
    return out


class Model:
    """Lexicon, trees and calibration; scores batches of texts."""

    def __init__(self, learned: dict[str, float], trees: BoostedTrees | None, calibration: Isotonic | None, base: float):
        self.learned, self.trees, self.calibration, self.base = learned, trees, calibration, base

    def score(self, texts: list[str | None]) -> np.ndarray:
        if self.trees is None:
            return np.full(len(texts), self.base)
        x = np.array([features(t, self.learned) for t in texts], np.float32).reshape(len(texts), len(NAMES))
        return self.calibration.of(self.trees.raw(x.astype(float)))


def _feature_rows(sample: DataFrame, lexicons: list[dict[str, float]]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(x, dependent, y, fold): features with the lexicon of all, and the dependent ones with the lexicon without each fold."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            x = []
            for t in b.column(0).to_pylist():
                read = Reading(t)
                x.append(read.features(lexicons[0]))
                for learned in lexicons[1:]:
                    own = x[-1] if learned.items() == lexicons[0].items() else read.features(learned)
                    x[-1] = x[-1] + [own[i] for i in _DEPENDENT]
            yield pa.RecordBatch.from_arrays([b.column(1), b.column(2), pa.array(x, pa.list_(pa.float32()))], ["label", "fold", "x"])

    rows = sample.select("text", "label", "fold").mapInArrow(lean(run), "label int, fold int, x array<float>").toArrow().combine_chunks()
    wide = rows["x"].combine_chunks().flatten().to_numpy().astype(float).reshape(len(rows), len(NAMES) + FOLDS * len(DEPENDENT))
    y, fold = rows["label"].to_numpy() > 0, rows["fold"].to_numpy()
    order = np.lexsort((*wide.T, fold, y))  # the same model whatever the order of rows
    wide = wide[order]
    return wide[:, : len(NAMES)], wide[:, len(NAMES) :].reshape(len(wide), FOLDS, len(DEPENDENT)), y[order].astype(float), fold[order]


def fit(docs: DataFrame, labels: DataFrame, column: str = "toxic", most: int = MAX_TRAIN, doc_id: str = "doc_id", text: str = "text", where=None) -> Model:
    """Train on at most `most` labelled documents (by hash); without both classes, the score is the toxic share.

    Their features, 66 numbers a document, come to the driver: 13 MB at the bound.  Calibration is fitted
    on predictions for folds that neither the lexicon nor the trees in question have seen.
    """
    picked = labelled_sample(labels, column, most, where)
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    sample = rows.join(F.broadcast(picked), "doc_id")
    sample = sample.select("text", "label", F.pmod(F.xxhash64("doc_id"), F.lit(FOLDS)).cast("int").alias("fold"))
    lexicons = learn_lexicons(sample)
    try:
        return _fitted(lexicons, *_feature_rows(sample, lexicons))
    finally:
        given_back()


def _fitted(lexicons: list[dict[str, float]], x: np.ndarray, dependent: np.ndarray, y: np.ndarray, fold: np.ndarray) -> Model:
    if not len(y) or y.min() == y.max():
        return Model(lexicons[0], None, None, float(y.mean()) if len(y) else 0.0)
    held = np.empty(len(y))
    for f in range(FOLDS):
        out = fold == f
        if out.any():
            inside, own = y[~out], x.copy()
            own[:, _DEPENDENT] = dependent[:, f]
            held[out] = BoostedTrees().fit(own[~out], inside).raw(own[out]) if len(inside) and inside.min() < inside.max() else 0.0
    return Model(lexicons[0], BoostedTrees().fit(x, y), Isotonic().fit(held, y), float(y.mean()))


def score_documents(docs: DataFrame, model: Model, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, score, predicted) of every whole text, one row per input row; null counts as empty."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            s = shared.value.score(b.column(1).to_pylist())
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(s, pa.float64()), pa.array((s >= REJECT).astype(np.int32))], ["doc_id", "score", "predicted"])

    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return rows.mapInArrow(lean(run), "doc_id long, score double, predicted int")


def _held_out(doc_id: str):
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 3 == 1


def op9_toxicity(spark, sf_dir: str) -> DataFrame:
    """Score of every document by a model that has not seen the held-out third of the labels."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    model = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), where=~_held_out("doc_id"))
    held = F.coalesce(_held_out("doc_id"), F.lit(False))
    return score_documents(docs, model).select("doc_id", held.alias("held_out"), "score", "predicted")


def stage_toxicity(spark, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: documents scored REJECT or above go, the others stay as they were."""
    model = fit(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"), where=~_held_out("doc_id"))
    shared, at = spark.sparkContext.broadcast(model), docs.columns.index("text")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in sliced(batches):
            yield b.filter(pa.array(shared.value.score(b.column(at).to_pylist()) < REJECT))

    return docs.mapInArrow(lean(run), docs.schema)
