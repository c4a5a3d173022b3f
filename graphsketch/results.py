"""Outcomes of tests.

REJECT speaks for the alternative.  For connectivity and cliques the property
is the alternative (REJECT: connected, has the clique); for colourings it is
the null (ACCEPT: colourable).
"""

from __future__ import annotations

from enum import Enum

from pyspark.sql import DataFrame, SparkSession


class Decision(str, Enum):
    ACCEPT = "ACCEPT"
    REJECT = "REJECT"


class Property(str, Enum):
    CONNECTED = "connected"
    COLORABLE = "colorable"
    CLIQUE = "clique"


#: What each decision says about the graph.
READS = {
    (Property.CONNECTED, Decision.REJECT): "connected",
    (Property.CONNECTED, Decision.ACCEPT): "disconnected",
    (Property.COLORABLE, Decision.REJECT): "not colorable",
    (Property.COLORABLE, Decision.ACCEPT): "colorable",
    (Property.CLIQUE, Decision.REJECT): "has the clique",
    (Property.CLIQUE, Decision.ACCEPT): "lacks the clique",
}

RESULT_SCHEMA = (
    "test string, property string, decision string, statistic double, threshold double, n long, d int, m int, s int, "
    "epsilon double, alpha double, k int, rho double, levels int, level_hit int, witness array<int>, regressions long, "
    "vertices_visited long, pairs_tested long, seed long, mode string"
)
RESULT_FIELDS = [f.split()[0] for f in RESULT_SCHEMA.split(", ")]


class UndecidedError(RuntimeError):
    """A search ended at its node budget; neither ACCEPT nor REJECT may be reported."""


def result_row(**values: object) -> tuple:
    unknown = set(values) - set(RESULT_FIELDS)
    if unknown:
        raise TypeError(f"unknown fields {sorted(unknown)}")
    values = {k: v.value if isinstance(v, Enum) else v for k, v in values.items()}
    return tuple(values.get(f) for f in RESULT_FIELDS)


def result_frame(spark: SparkSession, *rows: tuple) -> DataFrame:
    return spark.createDataFrame(list(rows), RESULT_SCHEMA)
