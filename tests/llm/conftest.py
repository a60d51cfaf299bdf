import pytest

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture
def docs(spark):
    """Documents from (doc_id, text) or (doc_id, text, source), with columns of clashing names."""

    def make(rows, clash=True):
        full = [(r[0], r[1], "en", r[2] if len(r) > 2 else "a", len(r[1] or "")) for r in rows]
        df = spark.createDataFrame(full, DOCS)
        if clash:
            from pyspark.sql import functions as F

            for name in ("class_id", "bucket", "size", "score", "key", "rep", "secret", "word"):
                df = df.withColumn(name, F.lit("clash"))
        return df

    return make


@pytest.fixture
def words():
    """Random words of a fixed seed."""
    import random

    rng = random.Random(5)
    vocabulary = ["".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(2, 8))) for _ in range(4000)]

    def make(n, seed):
        r = random.Random(seed)
        return [r.choice(vocabulary) for _ in range(n)]

    return make
