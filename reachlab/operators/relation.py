"""Edge relations: normalisation, node numbers, self loops."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachlab.schemas import GraphError
from reachlab.session import materialize


def normalize_edges(df: DataFrame, src: str = "src", dst: str = "dst", w: str | None = None, combine: str = "sum", on_null: str = "error", self_loops: str = "keep") -> DataFrame:
    """Distinct arcs (src, dst), with w merged by sum, min or max. Null endpoints raise or are dropped; self loops are kept or dropped."""
    edges = df.select(F.col(src).cast("bigint").alias("src"), F.col(dst).cast("bigint").alias("dst"), *([F.col(w).alias("w")] if w else []))
    if on_null == "error":
        if edges.where("src IS NULL OR dst IS NULL").limit(1).count():
            raise GraphError("an arc without a source or a destination")
    else:
        edges = edges.where("src IS NOT NULL AND dst IS NOT NULL")
    if self_loops == "drop":
        edges = edges.where("src != dst")
    if not w:
        return edges.distinct()
    return edges.groupBy("src", "dst").agg({"sum": F.sum, "min": F.min, "max": F.max}[combine]("w").alias("w"))


def self_loops(edges: DataFrame) -> DataFrame:
    return edges.where("src = dst").select(F.col("src").alias("node")).distinct()


def nodes_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").alias("node")).union(edges.select("dst")).distinct()


def numbered(df: DataFrame, *order: str, name: str = "rank") -> DataFrame:
    """Adds 1..n in the order of the columns: range partitions are counted, and only these counts reach the driver."""
    placed = materialize(df.repartitionByRange(*order).sortWithinPartitions(*order).withColumn("__at", F.monotonically_increasing_id()))
    part, within = F.shiftright("__at", 33), F.col("__at").bitwiseAND(F.lit((1 << 33) - 1))
    sizes = sorted(placed.groupBy(part.alias("p")).count().collect())
    base, total = {}, 0
    for p, n in sizes:
        base[p], total = total, total + n
    offset = F.create_map(*[F.lit(x).cast("bigint") for kv in base.items() for x in kv])[part] if base else F.lit(0)
    return placed.withColumn(name, offset + within + 1).drop("__at")


def intern_nodes(edges: DataFrame, src: str = "src", dst: str = "dst") -> tuple[DataFrame, DataFrame]:
    """Arcs over numbers for arcs over any orderable key, and the dictionary (key, node) of them."""
    keys = edges.select(F.col(src).alias("key")).union(edges.select(F.col(dst).alias("key"))).distinct()
    names = materialize(numbered(keys, "key", name="node"))
    one, two = names.select(F.col("key").alias(src), F.col("node").alias("__s")), names.select(F.col("key").alias(dst), F.col("node").alias("__d"))
    return edges.join(one, src).join(two, dst).select(F.col("__s").alias("src"), F.col("__d").alias("dst")).distinct(), names


def reversed_edges(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"))
