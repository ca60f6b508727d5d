"""Closures for given sources or destinations: the graph is cut down before anything is closed."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachlab.operators.hybrid import hybrid_closure
from reachlab.operators.relation import reversed_edges
from reachlab.session import Growing, materialize


def region(edges: DataFrame, sources: DataFrame) -> DataFrame:
    """Arcs on paths from the sources (node): a frontier that grows until nothing new is met."""
    edges = materialize(edges.select("src", "dst").distinct())
    seen = Growing(edges.sparkSession, "seen")
    front = seen.add(sources.select("node").distinct())
    while not front.isEmpty():
        met = edges.join(front.withColumnRenamed("node", "src"), "src", "left_semi").select(F.col("dst").alias("node")).distinct()
        front = seen.add(met.join(seen.all(), "node", "left_anti"))
    return materialize(edges.join(seen.all().withColumnRenamed("node", "src"), "src", "left_semi").select("src", "dst"))


def closure_from(edges: DataFrame, sources: DataFrame, **options) -> DataFrame:
    """Pairs whose source is one of the given nodes, found by a frontier for each of them within their region."""
    part = region(edges, sources)
    total = Growing(edges.sparkSession, "from")
    delta = total.add(part.join(sources.select(F.col("node").alias("src")).distinct(), "src", "left_semi").select("src", "dst"))
    while not delta.isEmpty():
        step = delta.select("src", F.col("dst").alias("mid")).join(part.select(F.col("src").alias("mid"), "dst"), "mid").select("src", "dst").distinct()
        delta = total.add(step.join(total.all(), ["src", "dst"], "left_anti").select("src", "dst"))
    return total.all()


def closure_to(edges: DataFrame, targets: DataFrame, **options) -> DataFrame:
    return reversed_edges(closure_from(reversed_edges(edges), targets, **options)).select("src", "dst")


def closure_between(edges: DataFrame, sources: DataFrame, targets: DataFrame) -> DataFrame:
    """Pairs from a source to a target: only arcs that lie both ahead of a source and behind a target are followed."""
    ahead = region(edges, sources)
    both = reversed_edges(region(reversed_edges(ahead), targets)).select("src", "dst")
    return closure_from(both, sources).join(targets.select(F.col("node").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst")


def reaches(edges: DataFrame, pairs: DataFrame) -> DataFrame:
    """(src, dst, reachable) for each given pair."""
    found = closure_between(edges, pairs.select(F.col("src").alias("node")), pairs.select(F.col("dst").alias("node")))
    return pairs.select("src", "dst").join(found.withColumn("reachable", F.lit(True)), ["src", "dst"], "left").select("src", "dst", F.coalesce("reachable", F.lit(False)).alias("reachable"))


def closure_of_region(edges: DataFrame, sources: DataFrame, **options) -> DataFrame:
    """As closure_from, by closing the whole region with the hybrid; for many sources."""
    return hybrid_closure(region(edges, sources), **options).join(sources.select(F.col("node").alias("src")).distinct(), "src", "left_semi").select("src", "dst")
