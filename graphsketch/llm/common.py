"""Pieces that several operators of this subpackage share."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: A word is a run of characters other than ASCII white space.  ``bytes.split``
#: splits UTF-8 text at exactly these six characters.
SPACE_CLASS = r"\x20\x09-\x0D"
WORD_PATTERN = rf"[^{SPACE_CLASS}]+"

#: Rows that a Python kernel turns into Python objects at once.
SLICE_ROWS = 512


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def slices(batches: Iterator[pa.RecordBatch], rows: int = SLICE_ROWS) -> Iterator[pa.RecordBatch]:
    """Cut record batches so that few texts are Python objects at a time."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def encoded(text: str | None) -> bytes:
    return b"" if text is None else text.encode("utf-8", "surrogatepass")


def word_count(text: Column) -> Column:
    """Number of words of a text, null for none, on the JVM."""
    return F.when(text.isNull(), F.lit(0)).otherwise(F.regexp_count(text, F.lit(rf"[^\x20\x09-\x0D]+"))).cast("long")


def document_columns(kept: DataFrame, docs: DataFrame) -> DataFrame:
    """The columns of ``docs`` in their order and types; ``n_chars`` counts the text as it now is."""
    out = []
    for field in docs.schema.fields:
        col = F.char_length("text") if field.name == "n_chars" else F.col(f"`{field.name}`")
        out.append(col.cast(field.dataType).alias(field.name))
    return kept.select(*out)
