"""Token counts by offset-mapped attribution.

A whole document is encoded once, so that no token is cut at a section's edge.  Token byte
lengths give spans, and a token that crosses an edge belongs to the section that holds
most of its bytes, the first one among equals.  Sections are the lines of a text by
default, or spans that the caller gives; what lies between spans is a gap.
"""

from __future__ import annotations

import base64
import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tristream.llm.common import sliced

LINE = re.compile(r"[^\n]*\n|[^\n]+")


def ranks_text(path: str | None = None) -> tuple[bytes, str]:
    """The vocabulary file and split pattern, read by the driver (1 MB) and sent to executors."""
    from tristream import _tokenizer_assets

    with open(path or _tokenizer_assets.path("byte_bpe_50k.tiktoken"), "rb") as f:
        return f.read(), _tokenizer_assets.PATTERN


class Attributor:
    """Encodes texts and sums their tokens by section."""

    def __init__(self, vocabulary: bytes, pattern: str):
        import tiktoken

        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, vocabulary.splitlines())}
        self.encoding = tiktoken.Encoding("attribution", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
        self.size = np.zeros(max(ranks.values()) + 1, np.int64)
        for token, i in ranks.items():
            self.size[i] = len(token)

    def token_ends(self, text: str) -> np.ndarray:
        """Byte offset at which each token ends."""
        ids = self.encoding.encode_to_numpy(text, disallowed_special=())
        return np.cumsum(self.size[ids])

    def tokens_by_section(self, text: str, edges: np.ndarray) -> np.ndarray:
        """Tokens of each section; edges: byte offsets, ascending, from 0 to the end of the text."""
        ends = self.token_ends(text)
        starts = np.append(0, ends[:-1]) if len(ends) else ends
        first = np.searchsorted(edges, starts, "right") - 1
        last = np.searchsorted(edges, ends, "left") - 1
        owner = first.copy()
        for i in np.flatnonzero(last > first):
            inner = np.clip(edges[first[i] : last[i] + 2], starts[i], ends[i])
            owner[i] = first[i] + int(np.diff(inner).argmax())
        return np.bincount(owner, minlength=max(0, len(edges) - 1))[: max(0, len(edges) - 1)]


def line_edges(text: str) -> tuple[list[int], np.ndarray]:
    """Character and byte offsets of the lines of a text, each with its line break."""
    chars, data = [0], [0]
    for m in LINE.finditer(text):
        chars.append(m.end())
        data.append(data[-1] + len(m.group().encode("utf-8", "surrogatepass")))
    return chars, np.array(data, np.int64)


def _run(shared, sections_of):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        tool = Attributor(*shared.value)
        for batch in sliced(batches):
            ids, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            given = batch.column(2).to_pylist() if batch.num_columns > 2 else [None] * len(ids)
            total, lists = [], []
            for text, spans in zip(texts, given, strict=True):
                text = (text or "").encode("utf-8", "replace").decode()
                chars, edges, names = sections_of(text, spans)
                n = tool.tokens_by_section(text, edges) if text else np.zeros(0, np.int64)
                total.append(int(n.sum()))
                lists.append([{"section": k, "start": a, "end": b, "n_tokens": int(c)} for k, a, b, c in zip(names, chars, chars[1:], n.tolist(), strict=False)])
            kind = pa.list_(pa.struct([("section", pa.int32()), ("start", pa.int64()), ("end", pa.int64()), ("n_tokens", pa.int64())]))
            yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(total, pa.int64()), pa.array(lists, kind)], ["doc_id", "n_tokens", "sections"])

    return run


SCHEMA = "doc_id long, n_tokens long, sections array<struct<section:int,start:long,end:long,n_tokens:long>>"


def _lines(text: str, _):
    chars, edges = line_edges(text)
    return chars, edges, range(len(chars) - 1)


def _spans(text: str, spans: list | None):
    """Given spans in order, cut to the text and where they overlap; section -1 is a gap."""
    cuts, names = [0], []
    for k, s in sorted(enumerate(spans or []), key=lambda x: (x[1]["start"] if x[1] else 0, x[0])):
        if s is None or s["start"] is None or s["end"] is None:
            continue
        a, b = max(cuts[-1], min(s["start"], len(text))), min(s["end"], len(text))
        if b <= a:
            continue
        if a > cuts[-1]:
            cuts.append(a)
            names.append(-1)
        cuts.append(b)
        names.append(k)
    if cuts[-1] < len(text):
        cuts.append(len(text))
        names.append(-1)
    sizes = [len(text[a:b].encode("utf-8", "surrogatepass")) for a, b in zip(cuts, cuts[1:], strict=False)]
    return cuts, np.append(0, np.cumsum(sizes)).astype(np.int64), names


def count_tokens(docs: DataFrame, spans: str | None = None, path: str | None = None, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_tokens, sections) of whole texts, one row per input row.

    sections: (section, start, end, n_tokens) in characters; lines by default, or the
    array<struct<start,end>> column `spans`, whose gaps count as section -1.  Section
    counts add up to n_tokens.  A null or empty text has no sections and 0 tokens; lone
    surrogates, which have no UTF-8 form, count as "?".
    """
    shared = docs.sparkSession.sparkContext.broadcast(ranks_text(path))
    columns = [F.col(doc_id).cast("long").alias("doc_id"), F.col(text).alias("text")] + ([F.col(spans).alias("spans")] if spans else [])
    return docs.select(*columns).mapInArrow(_run(shared, _spans if spans else _lines), SCHEMA)


def op10_token_counts(spark, sf_dir: str) -> DataFrame:
    """Tokens of every document, and of each of its lines."""
    return count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"))
