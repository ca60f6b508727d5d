"""Iterative closures: recomputing an expression until nothing new appears."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from reachlab.operators import condense
from reachlab.schemas import CyclicGraph, GraphError
from reachlab.session import Growing, materialize

MAX_ROUNDS = 10_000


def _compose(left: DataFrame, right: DataFrame) -> DataFrame:
    """Pairs (a, c) for (a, b) of left and (b, c) of right; with duplicates."""
    return left.select("src", F.col("dst").alias("__mid")).join(right.select(F.col("src").alias("__mid"), "dst"), "__mid").select("src", "dst")


def naive_closure(edges: DataFrame, trace: list[dict] | None = None, max_rounds: int = MAX_ROUNDS) -> DataFrame:
    """All pairs are joined with the arcs in every round: what was found is found again, and written again."""
    edges = materialize(edges.select("src", "dst").distinct())
    total, size = edges, edges.count()
    for k in range(1, max_rounds + 1):
        total = materialize(edges.union(_compose(total, edges)).distinct())
        new = total.count()
        if trace is not None:
            trace.append({"round": k, "total": new, "new": new - size})
        if new == size:
            return total
        size = new
    raise GraphError(f"not closed after {max_rounds} rounds")


def _rounds(edges: DataFrame, step, met, trace: list[dict] | None, max_rounds: int, late: list | None) -> DataFrame:
    """total grows by what step(total, delta) makes that is new, until that is nothing. Every pair is written once; the
    trace counts pairs made, new ones, and duplicates (made more than once, or there already). How many are made follows
    from the pairs of the rounds before, by met(), so the rounds are the same with a trace and without one. late gets a
    function that returns the trace, in place of a trace that is counted at once."""
    total = Growing(edges.sparkSession, "rounds")
    delta = total.add(edges.select("src", "dst").distinct())
    for k in range(1, max_rounds + 1):
        made = step(total.all(), delta).distinct()
        delta = total.add(made.join(total.all(), ["src", "dst"], "left_anti").select("src", "dst"))
        if delta.isEmpty():
            if late is not None:
                late.append(lambda: _counted(total, met))
            if trace is not None:
                trace += _counted(total, met)
            return total.all()
    raise GraphError(f"not closed after {max_rounds} rounds")


def _counted(total: Growing, met) -> list[dict]:
    """The trace of all rounds, from the pairs as they were written, round by round; no pair is made again."""
    pairs = total.spark.read.schema("src bigint, dst bigint, part int").parquet(total.path)
    new = {r["part"]: r["count"] for r in pairs.groupBy("part").count().collect()}
    made = {r["part"]: r["made"] for r in met(pairs).groupBy("part").agg(F.sum("made").alias("made")).collect()}
    rounds = [(k, made.get(k - 1, 0), new.get(k, 0)) for k in range(1, len(total.parts))]
    return [{"round": k, "produced": p, "new": n, "duplicates": p - n} for k, p, n in rounds]


def _met_by_arcs(edges: DataFrame, end: str, other: str):
    """Pairs that a round's pairs make as their `end` meets the arcs' `other`: (part, made) for each node."""
    degree = edges.groupBy(F.col(other).alias(end)).agg(F.count("*").alias("arcs"))
    return lambda pairs: pairs.groupBy("part", end).count().join(degree, end).select("part", (F.col("count") * F.col("arcs")).alias("made"))


def _met_by_all(pairs: DataFrame) -> DataFrame:
    """Pairs that all pairs up to a round make among themselves: for each node, those that end there times those that start
    there; (part, made) for each round's last state of a node."""
    ends = pairs.select("part", F.col("dst").alias("node"), F.lit(1).alias("i"), F.lit(0).alias("o")).unionByName(pairs.select("part", F.col("src").alias("node"), F.lit(0).alias("i"), F.lit(1).alias("o")))
    changes = ends.groupBy("part", "node").agg(F.sum("i").alias("i"), F.sum("o").alias("o"))
    upto = W.partitionBy("node").orderBy("part")
    product = changes.select("part", "node", (F.sum("i").over(upto) * F.sum("o").over(upto)).alias("product"))
    steps = product.select("part", (F.col("product") - F.lag("product", 1, 0).over(upto)).alias("step")).groupBy("part").agg(F.sum("step").alias("step"))
    parts = pairs.select("part").distinct()
    return parts.join(F.broadcast(steps.withColumnRenamed("part", "before")), F.col("before") <= F.col("part")).select("part", F.col("step").alias("made"))


def semi_naive_closure(edges: DataFrame, direction: str = "right", trace: list[dict] | None = None, max_rounds: int = MAX_ROUNDS, late: list | None = None) -> DataFrame:
    """Only pairs that are new join again: with the arcs to their right, or to their left."""
    edges = materialize(edges.select("src", "dst").distinct())
    if direction == "right":
        return _rounds(edges, lambda total, delta: _compose(delta, edges), _met_by_arcs(edges, "dst", "src"), trace, max_rounds, late)
    return _rounds(edges, lambda total, delta: _compose(edges, delta), _met_by_arcs(edges, "src", "dst"), trace, max_rounds, late)


def logarithmic_closure(edges: DataFrame, trace: list[dict] | None = None, max_rounds: int = 64, late: list | None = None) -> DataFrame:
    """Squaring: after round k all paths of up to 2^k arcs are there."""
    return _rounds(edges, lambda total, delta: _compose(total, total), _met_by_all, trace, max_rounds, late)


def recursive_sql_closure(edges: DataFrame) -> DataFrame:
    """The engine's own recursive query: it walks paths, not pairs, so for small and shallow acyclic graphs only."""
    spark: SparkSession = edges.sparkSession
    edges = materialize(edges)
    if not condense.scc(edges).where("cyclic").isEmpty():
        raise CyclicGraph("the recursive query would not end on a cycle")
    # the engine stops at a million rows of walks and a hundred rounds unless told otherwise; the rows are written while it is told
    limits = {"spark.sql.cteRecursionRowLimit": "-1", "spark.sql.cteRecursionLevelLimit": "-1"}
    before = {k: spark.conf.get(k, None) for k in limits}
    try:
        for k, v in limits.items():
            spark.conf.set(k, v)
        return materialize(_walks(spark, edges))
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def _walks(spark: SparkSession, edges: DataFrame) -> DataFrame:
    return spark.sql(
        """WITH RECURSIVE walk(src, dst, n) AS (
             SELECT src, dst, 1 FROM {edges}
             UNION ALL
             SELECT walk.src, e.dst, n + 1 FROM walk JOIN {edges} e ON walk.dst = e.src)
           SELECT DISTINCT src, dst FROM walk""",
        edges=edges,
    )


def hops(edges: DataFrame, max_rounds: int = MAX_ROUNDS) -> DataFrame:
    """(src, dst, hops): the fewest arcs from one to the other."""
    edges = materialize(edges.select("src", "dst").distinct())
    total = Growing(edges.sparkSession, "hops")
    delta = total.add(edges.withColumn("hops", F.lit(1).cast("bigint")))
    for k in range(2, max_rounds + 1):
        delta = total.add(_compose(delta, edges).distinct().join(total.all(), ["src", "dst"], "left_anti").withColumn("hops", F.lit(k).cast("bigint")))
        if delta.isEmpty():
            return total.all()
    raise GraphError(f"not closed after {max_rounds} rounds")
