"""Tuple-I/O of the strip algorithms in closed form, from the graph, its closure and its blocks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from reachlab.operators.hybrid import transitive_reduction, unmarked


def set_sizes(closure: DataFrame) -> DataFrame:
    return closure.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("size"))


def rj_basic(dag: DataFrame, closure: DataFrame, marking: bool = True) -> int:
    """Tuples fetched row by row: the set of each arc's target; with marking only of arcs no sibling replaces."""
    arcs = transitive_reduction(dag, closure) if marking else dag
    return arcs.join(set_sizes(closure), F.col("dst") == F.col("node")).agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]


def blocked_fetches(dag: DataFrame, closure: DataFrame, block: Column, block_of_target: Column, marking: bool = True) -> DataFrame:
    """(block, dst): off-block sets that each strip fetches, each once. Columns give the strips of src and dst."""
    off = dag.where(block_of_target < block).select("src", "dst")
    arcs = unmarked(off, closure) if marking else off
    return arcs.select(block.alias("block"), "dst").distinct()


def rj_blocked(dag: DataFrame, closure: DataFrame, block: Column, block_of_target: Column, marking: bool = True) -> int:
    found = blocked_fetches(dag, closure, block, block_of_target, marking)
    return found.join(set_sizes(closure), F.col("dst") == F.col("node")).agg(F.coalesce(F.sum("size"), F.lit(0))).first()[0]


def total_io(n_arcs: int, n_closure: int, r_j: int, presorted: bool = True) -> int:
    """Sort (two per arc), rows in, rows out, sets fetched."""
    return (2 * n_arcs if presorted else 0) + n_arcs + n_closure + r_j


def worst_case_io(n: int, memory: int, kind: str) -> float:
    """Asymptotic bounds: strips fetch n^4 / memory tuples, squares n^3 / sqrt(memory)."""
    return n**4 / memory if kind == "strips" else n**3 / memory**0.5


def worst_case_of(n: Column, memory: int, kind: str) -> Column:
    """worst_case_io() of a column of node counts, rounded down."""
    return F.floor(n * n * n * n / memory if kind == "strips" else n * n * n / F.lit(memory**0.5)).cast("bigint")


def feasible(memory: int, n_closure: int, largest_set: int) -> bool:
    """The closure must not fit, and two successor sets must."""
    return 2 * largest_set <= memory < n_closure
