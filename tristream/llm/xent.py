"""Language-model scores by cross-entropy difference.

A target and a background bigram model share one vocabulary: every word of the corpus, and one
symbol for words outside it; both have the same order, smoothing and interpolation, and the background counts all documents.
Words and bigrams count from their first occurrence on, so both models
grow with the corpus and no table of them is gathered in one place.  Texts are kept as runs of about
RUN words.  Each run asks for the counts of its distinct words and bigrams; askers are dealt by
hash into slots, where the counts of all runs are summed, and the sums go back to the runs that asked.
A document's score is the mean over its tokens of the target's loss less the background's: the
lower, the more it resembles target text.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.llm.common import WordHashes, cut, mix, sliced, with_target, word_hashes

WEIGHT, ADD = 0.6, 0.5
RUN = 1 << 20
GRAM_BITS = 48
#: Slots are 2^SLOT_BITS at least, and more once there are more runs than half of them.
SLOT_BITS = 11
RUNS = "run long, slot int, ids array<long>, x binary, y binary, z binary, words long, targets long"
REPLIES = "run long, slot int, x binary, y binary"


def _word_grams(h: np.ndarray) -> np.ndarray:
    """Numbers of GRAM_BITS; of the lowest two, one tells bigrams from words and one is free for a mark.

    46 bits of hash tell grams apart: of 10^9 distinct ones, one in 70,000 shares its count with another.
    """
    return h >> np.uint64(64 - GRAM_BITS) & ~np.uint64(3)


def _pair_grams(first: np.ndarray, second: np.ndarray) -> np.ndarray:
    return _word_grams(mix(first * np.uint64(0x9E3779B97F4A7C15) + second * np.uint64(3))) | np.uint64(2)


def _narrow(x: np.ndarray) -> bytes:
    """Whole numbers in as few bytes each as the greatest takes, all lowest bytes first; the first byte tells how many."""
    wide = max(1, (int(x.max(initial=0)).bit_length() + 7) // 8)
    return bytes([wide]) + x.astype("<u8").view(np.uint8).reshape(-1, 8)[:, :wide].T.tobytes()


def _widened(b: bytes) -> np.ndarray:
    part = np.frombuffer(b, np.uint8, offset=1).reshape(b[0], -1).T
    out = np.zeros((len(part), 8), np.uint8)
    out[:, : b[0]] = part
    return out.view("<u8").ravel()


def _squeezed(b: bytes) -> bytes:
    return len(b).to_bytes(8, "little") + pa.compress(b, "zstd", asbytes=True)


def _unsqueezed(b: bytes) -> bytes:
    return pa.decompress(b[8:], int.from_bytes(b[:8], "little"), "zstd", asbytes=True)


def _packed(x: np.ndarray) -> bytes:
    """Counts in a byte each, and those of 255 and above once more at the end."""
    return len(x).to_bytes(4, "little") + np.minimum(x, 255).astype(np.uint8).tobytes() + x[x >= 255].astype("<i8").tobytes()


def _unpacked(b: bytes) -> np.ndarray:
    n = int.from_bytes(b[:4], "little")
    x = np.frombuffer(b, np.uint8, n, 4).astype(np.int64)
    x[x == 255] = np.frombuffer(b, "<i8", offset=4 + n)
    return x


def _steps(grams: np.ndarray) -> bytes:
    """Grams in order as the first and the steps between; their lowest bit is 0."""
    half = grams >> np.uint64(1)
    return half[:1].tobytes() + _narrow(np.diff(half))


def _grams(b: bytes) -> np.ndarray:
    return np.cumsum(np.concatenate([np.frombuffer(b, np.uint64, 1), _widened(b[8:])]), dtype=np.uint64) << np.uint64(1)


def _encode(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Runs of documents: ids, sizes with the target mark (x), distinct words (y), and each token's place among these (z)."""
    memo, part, nth = WordHashes(), TaskContext.get().partitionId(), 0
    ids: list = []
    sizes: list[int] = []
    held: list[np.ndarray] = []
    size = wanted = 0

    def out() -> pa.RecordBatch:
        words, at = np.unique(np.concatenate(held), return_inverse=True)
        row = {
            "run": pa.array([part << 32 | nth], pa.int64()), "slot": pa.array([-1], pa.int32()), "ids": pa.array([ids], pa.list_(pa.int64())),
            "x": pa.array([np.array(sizes, np.int64).tobytes()]), "y": pa.array([words.tobytes()]), "z": pa.array([_squeezed(_narrow(at))]),
            "words": pa.array([size], pa.int64()), "targets": pa.array([wanted], pa.int64()),
        }
        return pa.RecordBatch.from_arrays(list(row.values()), list(row))

    for b in sliced(batches):
        for doc, text, target in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist(), strict=True):
            w = _word_grams(word_hashes(text, memo))
            ids.append(doc)
            sizes.append(len(w) << 1 | target)
            held.append(w)
            size += len(w)
            wanted += len(w) * target
            if size >= RUN or len(ids) >= RUN:
                yield out()
                nth += 1
                ids, sizes, held = [], [], []
                size = wanted = 0
    if ids:
        yield out()


class Run:
    """A run's texts, as read back."""

    def __init__(self, sizes: bytes, words: bytes, at: bytes):
        marked = np.frombuffer(sizes, np.int64)
        self.sizes, self.target = marked >> 1, marked & 1
        self.words, self.at = np.frombuffer(words, np.uint64), _widened(_unsqueezed(at)).astype(np.int64)
        self.doc = np.repeat(np.arange(len(self.sizes)), self.sizes)
        self.second = np.flatnonzero(self.doc[1:] == self.doc[:-1]) + 1  # tokens with one before them in their text
        self.pairs = _pair_grams(self.words[self.at[self.second - 1]], self.words[self.at[self.second]])

    def counts(self) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Distinct grams in order, and their counts in all text and in target text."""
        target = self.target[self.doc]
        # the mark of target text rides on the hash, so one plain sort does
        marked = self.pairs | target[self.second].astype(np.uint64)
        marked.sort()
        grams = marked & ~np.uint64(1)
        first = np.flatnonzero(np.append(True, grams[1:] != grams[:-1])[: len(grams)])
        n = np.diff(np.append(first, len(grams)))
        t = np.add.reduceat((marked & np.uint64(1)).astype(np.int64), first) if len(first) else n
        grams = np.concatenate([self.words, grams[first]])
        n = np.concatenate([np.bincount(self.at, minlength=len(self.words)), n])
        t = np.concatenate([np.bincount(self.at[target == 1], minlength=len(self.words)), t])
        order = np.argsort(grams)
        return grams[order], n[order], t[order]

    def losses(self, n: np.ndarray, t: np.ndarray, totals: np.ndarray, vocabulary: int) -> np.ndarray:
        """Mean target loss less background loss of each document, in nats; n and t go with the grams of `counts`."""
        grams = np.concatenate([self.words, np.unique(self.pairs)])
        grams.sort()
        count = np.stack([n, t]).astype(float)
        word = count[:, np.searchsorted(grams, self.words)]
        p = ((word + ADD) / (totals[:, None] + ADD * (vocabulary + 1)))[:, self.at]
        pair = count[:, np.searchsorted(grams, self.pairs)]
        context = np.maximum(word, 1.0)[:, self.at[self.second - 1]]
        p[:, self.second] = WEIGHT * pair / context + (1 - WEIGHT) * p[:, self.second]
        total = np.bincount(self.doc, np.log(p[0]) - np.log(p[1]), len(self.sizes))  # counts of all text come first
        return total / np.maximum(self.sizes, 1)


def _ask(bits: int):
    """Runs to (run, slot, x, y, z): a slot's distinct grams, their counts, and their counts in target text."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for i in range(b.num_rows):
                name, *row = (b.column(c)[i].as_py() for c in range(4))
                grams, n, t = Run(*row).counts()
                slot = (grams >> np.uint64(GRAM_BITS - bits)).astype(np.int32)
                at = np.flatnonzero(np.append(True, slot[1:] != slot[:-1])[: len(slot)])
                ends = np.append(at, len(slot))[1:]
                for k in range(0, len(at), 256):
                    cuts = list(zip(at[k : k + 256].tolist(), ends[k : k + 256].tolist(), strict=True))
                    yield pa.RecordBatch.from_arrays(
                        [pa.array([name] * len(cuts), pa.int64()), pa.array(slot[at[k : k + 256]])]
                        + [pa.array([f(x[i:j]) for i, j in cuts], pa.binary()) for x, f in ((grams, _steps), (n, _packed), (t, _packed))],
                        ["run", "slot", "x", "y", "z"],
                    )

    return run


def _grouped(batches: Iterator[pa.RecordBatch], column: int) -> Iterator[list[tuple]]:
    """Rows of equal value in a column, which come one after another."""
    held: list[tuple] = []
    for b in batches:
        for row in zip(*(b.column(c).to_pylist() for c in range(b.num_columns)), strict=True):
            if held and held[0][column] != row[column]:
                yield held
                held = []
            held.append(row)
    if held:
        yield held


def _answer(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(run, slot, x, y): sums of all runs' counts, in the order in which a run asked for them."""
    for rows in _grouped(batches, 1):
        asked = [_grams(r[2]) for r in rows]
        place = np.unique(np.concatenate(asked), return_inverse=True)[1]
        sums = []
        for c in (3, 4):
            count = np.concatenate([_unpacked(r[c]) for r in rows])
            sums.append(np.bincount(place, count).astype(np.int64)[place])
        ends = np.cumsum([len(a) for a in asked])
        cuts = list(zip((ends - [len(a) for a in asked]).tolist(), ends.tolist(), strict=True))
        yield pa.RecordBatch.from_arrays(
            [pa.array([r[0] for r in rows], pa.int64()), pa.array([r[1] for r in rows], pa.int32())] + [pa.array([_packed(s[i:j]) for i, j in cuts], pa.binary()) for s in sums],
            ["run", "slot", "x", "y"],
        )


def _vocabulary(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for b in batches:
        for row in b.column(0).to_pylist():
            words = pa.array(np.frombuffer(row, np.int64))
            for at in range(0, len(words), 1 << 17):
                yield pa.RecordBatch.from_arrays([words[at : at + (1 << 17)]], ["word"])


def _score(totals: tuple[int, int], vocabulary: int):
    """A run with its answers, by slot, to (doc_id, n_tokens, score)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for rows in _grouped(batches, 0):
            _, _, ids, sizes, words, at = rows[0]
            texts = Run(sizes, words, at)
            n, t = (np.concatenate([np.zeros(0, np.int64), *[_unpacked(r[c]) for r in rows[1:]]]) for c in (3, 4))
            score = texts.losses(n, t, np.array(totals, float), vocabulary) if totals[1] else np.zeros(len(ids))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(texts.sizes), pa.array(score)], ["doc_id", "n_tokens", "score"])

    return run


def score_documents(docs: DataFrame) -> DataFrame:
    """(doc_id, n_tokens, score) of whole texts (doc_id, text, target)."""
    runs = cut(docs.mapInArrow(_encode, RUNS))
    size = runs.agg(F.count("*").alias("runs"), F.coalesce(F.sum("words"), F.lit(0)).alias("words"), F.coalesce(F.sum("targets"), F.lit(0)).alias("targets")).first()
    vocabulary = runs.select("y").mapInArrow(_vocabulary, "word long").distinct().count()
    bits = max(SLOT_BITS, int(size.runs).bit_length() + 1)
    asked = runs.select("run", "x", "y", "z").mapInArrow(_ask(bits), "run long, slot int, x binary, y binary, z binary")
    replies = asked.repartition("slot").sortWithinPartitions("slot").mapInArrow(_answer, REPLIES)
    texts = runs.select("run", "slot", "ids", "x", "y", "z")
    both = texts.unionByName(replies, allowMissingColumns=True).repartition("run").sortWithinPartitions("run", "slot")
    return both.mapInArrow(_score((size.words, size.targets), vocabulary), "doc_id long, n_tokens long, score double")


def cross_entropy_difference(docs: DataFrame, labels: DataFrame, column: str = "quality", doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_tokens, score), one row per input row; the lower, the closer to documents labelled 1.

    Null and wordless texts score 0, and so do all without target documents or words; rows that
    repeat a doc_id are scored each by its own text.
    """
    rows = docs.select(F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text"))
    return score_documents(with_target(rows, labels, column))


def op7_cross_entropy_difference(spark, sf_dir: str) -> DataFrame:
    """Score of every document under models of good text and of all text."""
    return cross_entropy_difference(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/labels.parquet"))
