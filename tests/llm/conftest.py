import pytest
from pyspark.sql import types as T

DOCS = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("text", T.StringType()), T.StructField("lang", T.StringType()), T.StructField("source", T.StringType()), T.StructField("n_chars", T.LongType())])

#: Names that operators use for their own columns and results.
CLASHES = ("code", "quality", "removed_lines", "removed_words", "license", "own_license", "body", "size", "shard", "hash", "score", "sequence_id", "gram", "component_id", "turn")


@pytest.fixture(scope="session")
def documents(spark):
    """Makes a documents table from (doc_id, text[, source]) rows."""

    def make(rows, clashes=False):
        full = [(r[0], r[1], "en", r[2] if len(r) > 2 else "s0", None if r[1] is None else len(r[1])) for r in rows]
        df = spark.createDataFrame(full, DOCS)
        if clashes:
            from pyspark.sql import functions as F

            for name in CLASHES:
                df = df.withColumn(name, F.lit("taken"))
        return df

    return make


def prose(seed, words, line=12):
    """Distinct-looking sentences, reproducible."""
    import random

    rng = random.Random(seed)
    out = []
    for start in range(0, words, line):
        n = min(line, words - start)
        out.append(" ".join("".join(rng.choice("abcdefghijklmnop") for _ in range(rng.randint(3, 8))) for _ in range(n)).capitalize() + ".")
    return "\n".join(out)


@pytest.fixture(scope="session")
def awkward():
    """Rows that every operator must survive: nulls, empty, very long, ties, repeats."""
    long = prose(1, 30_000)
    return [
        (1, prose(2, 120), "a"),
        (2, prose(2, 120), "b"),
        (2, prose(2, 120), "b"),
        (3, None, "a"),
        (4, "", None),
        (5, " \t\n\x0b\f\r ", ""),
        (6, long, "b"),
        (None, prose(3, 60), None),
        (None, None, None),
        (7, "word", "é"),
        (8, "ein Wort   zwei \U0001f600 drei", "a"),
        (9, "x " * 400, "a"),
    ]
