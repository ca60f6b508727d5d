"""Path problems: values over all paths, by a pair of operations."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from reachlab.operators import condense
from reachlab.operators.relation import reversed_edges
from reachlab.schemas import GraphError
from reachlab.session import Growing, materialize


@dataclass(frozen=True)
class Algebra:
    """plus joins the values of different paths, times the parts of one path. absorptive: going around a cycle never
    improves a value, so cyclic graphs are allowed."""

    name: str
    plus: Callable[[Column], Column]
    times: Callable[[Column, Column], Column]
    absorptive: bool = False


SUM_PRODUCT = Algebra("sum-product", F.sum, lambda a, b: a * b)
SHORTEST = Algebra("min-plus", F.min, lambda a, b: a + b, True)
LONGEST = Algebra("max-plus", F.max, lambda a, b: a + b)
WIDEST = Algebra("max-min", F.max, lambda a, b: F.least(a, b), True)
RELIABLE = Algebra("max-times", F.max, lambda a, b: a * b, True)
REACHES = Algebra("or-and", F.bool_or, lambda a, b: a & b, True)


def path_values(arcs: DataFrame, algebra: Algebra, value: str = "w", marking: bool = False, type_: str | None = None, max_rounds: int = 10_000) -> DataFrame:
    """(src, dst, val) for each pair with a path. Acyclic graphs layer by layer, each arc once with its own value; cyclic
    ones by relaxation, if the algebra is absorptive. Marking drops contributions and is refused but for reachability."""
    if marking and algebra is not REACHES:
        raise GraphError(f"marking would drop paths, which {algebra.name} must count")
    arcs = arcs.select("src", "dst", F.col(value).alias("w"))
    kind = type_ or dict(arcs.dtypes)["w"]
    arcs = materialize(arcs.groupBy("src", "dst").agg(algebra.plus(F.col("w")).cast(kind).alias("w")))
    cyclic = not condense.scc(arcs).where("cyclic").isEmpty()
    if cyclic:
        if not algebra.absorptive:
            raise GraphError(f"{algebra.name} is not defined on cycles")
        return _relax(arcs, algebra, kind, max_rounds)
    if arcs.isEmpty():
        return arcs.select("src", "dst", F.col("w").alias("val"))
    placed = condense.layers(arcs)
    depth = placed.agg(F.max("layer")).first()[0]
    arcs = materialize(arcs.join(placed.select(F.col("node").alias("src"), "layer"), "src"))
    total = Growing(arcs.sparkSession, "values")
    for k in range(1, depth + 1):
        own = arcs.where(F.col("layer") == k)
        made = own.select("src", "dst", F.col("w").alias("val"))
        if total.parts:
            longer = own.select("src", F.col("dst").alias("mid"), "w").join(total.all().select(F.col("src").alias("mid"), "dst", "val"), "mid")
            made = made.unionByName(longer.select("src", "dst", algebra.times(F.col("w"), F.col("val")).cast(kind).alias("val"))).groupBy("src", "dst").agg(algebra.plus(F.col("val")).cast(kind).alias("val"))
        total.add(made)  # rows of one layer have all their values now
    return total.all()


def _relax(arcs: DataFrame, algebra: Algebra, kind: str, max_rounds: int) -> DataFrame:
    total = delta = materialize(arcs.select("src", "dst", F.col("w").alias("val")))
    for _ in range(max_rounds):
        made = delta.select("src", F.col("dst").alias("mid"), "val").join(arcs.select(F.col("src").alias("mid"), "dst", "w"), "mid").select("src", "dst", algebra.times(F.col("val"), F.col("w")).cast(kind).alias("val"))
        best = made.groupBy("src", "dst").agg(algebra.plus(F.col("val")).alias("new")).join(total, ["src", "dst"], "left")
        both = F.array_min if algebra.name == "min-plus" else F.array_max
        better = F.when(F.col("val").isNull(), F.col("new")).otherwise(both(F.array("new", "val")))
        delta = materialize(best.where(F.col("val").isNull() | (better != F.col("val"))).select("src", "dst", F.col("new").alias("val")))
        if delta.isEmpty():
            return total
        total = materialize(total.join(delta, ["src", "dst"], "left_anti").unionByName(delta))
    raise GraphError(f"values still change after {max_rounds} rounds; a cycle improves them")


def bom_quantities(arcs: DataFrame) -> DataFrame:
    """(src, dst, qty): how many of dst one src contains, over all ways; exact decimals, overflow raises."""
    found = path_values(arcs.withColumn("w", F.col("w").cast("decimal(38,0)")), SUM_PRODUCT, type_="decimal(38,0)")
    return found.withColumnRenamed("val", "qty")


def bom_cost(arcs: DataFrame, unit_cost: DataFrame) -> DataFrame:
    """(node, cost): the cost of the leaf parts in each assembly. unit_cost: (node, cost)."""
    leaves = arcs.select(F.col("dst").alias("node")).distinct().join(arcs.select(F.col("src").alias("node")).distinct(), "node", "left_anti")
    parts = bom_quantities(arcs).join(leaves.withColumnRenamed("node", "dst"), "dst").join(unit_cost.withColumnRenamed("node", "dst"), "dst")
    return parts.groupBy(F.col("src").alias("node")).agg(F.sum(F.col("qty") * F.col("cost")).alias("cost"))


def path_counts(edges: DataFrame) -> DataFrame:
    found = path_values(edges.select("src", "dst", F.lit(1).cast("decimal(38,0)").alias("w")), SUM_PRODUCT, type_="decimal(38,0)")
    return found.withColumnRenamed("val", "n_paths")


def bom_levels(edges: DataFrame, root: int, max_levels: int = 1000) -> DataFrame:
    """(level, src, dst): the indented explosion of one assembly; an arc appears on each level it is used at. Raises where
    there are more levels than max_levels, as on a cycle."""
    edges = materialize(edges.select("src", "dst").distinct())
    out = Growing(edges.sparkSession, "levels")
    front = out.add(edges.where(F.col("src") == root).select(F.lit(1).alias("level"), "src", "dst"))
    for k in range(2, max_levels + 2):
        if front.isEmpty():
            return out.all()
        if k > max_levels + 1:
            break
        below = edges.join(front.select(F.col("dst").alias("src")).distinct(), "src", "left_semi")
        if k == max_levels + 1:
            if not below.isEmpty():
                break
            return out.all()
        front = out.add(below.select(F.lit(k).alias("level"), "src", "dst"))
    raise GraphError(f"more than {max_levels} levels below {root}; a cycle has no last one")


def path_witness(edges: DataFrame) -> DataFrame:
    """(src, dst, hops, path): one shortest path for each pair; among equals the one with the smallest nodes."""
    arcs = edges.select("src", "dst", F.struct(F.lit(1).cast("bigint").alias("hops"), F.array("src", "dst").alias("path")).alias("w"))
    both = Algebra("min-path", F.min, lambda a, b: F.struct((a["hops"] + b["hops"]).alias("hops"), F.concat(a["path"], F.slice(b["path"], 2, F.greatest(F.size(b["path"]) - 1, F.lit(0)))).alias("path")))
    found = path_values(arcs, both)
    return found.select("src", "dst", "val.hops", "val.path")


def where_used(edges: DataFrame, parts: DataFrame) -> DataFrame:
    """(node, part): all assemblies of the given parts (node)."""
    from reachlab.operators.selection import closure_from

    return closure_from(reversed_edges(edges), parts).select(F.col("dst").alias("node"), F.col("src").alias("part"))


