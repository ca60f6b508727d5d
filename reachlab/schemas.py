"""Schemas of the engine's relations, and the checks that inputs go through."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import types as T

EDGES = T.StructType([T.StructField("src", T.LongType(), False), T.StructField("dst", T.LongType(), False)])
PAIRS = "src bigint, dst bigint"
COMPS = "node bigint, comp bigint, comp_size bigint, cyclic boolean"
COST_FIELDS = ("sort_reads", "sort_writes", "r_i", "w_i", "r_j", "excess_reads", "excess_writes", "reblock_reads", "total", "unions", "duplicates")


class GraphError(ValueError):
    """A graph that an algorithm can't take."""


class CyclicGraph(GraphError):
    """An acyclic graph was asked for."""


class Infeasible(GraphError):
    """A memory in which an algorithm can't run, or needn't: see plans.iocost.feasible()."""


class TooLarge(GraphError):
    """More than a one-task algorithm or a size guard allows."""


def require(df: DataFrame, **types: str) -> DataFrame:
    """df, if it has these columns with these types (simple names); otherwise an error that says what is wrong."""
    have = dict(df.dtypes)
    wrong = {c: (t, have.get(c)) for c, t in types.items() if have.get(c) != t}
    if wrong:
        raise GraphError("; ".join(f"column {c} should be {t}, is {h or 'missing'}" for c, (t, h) in wrong.items()))
    return df
