"""Closures from SQL: views of closures, and a table function for many small graphs."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf

from reachlab.operators.hybrid import hybrid_closure
from reachlab.schemas import TooLarge
from reachlab.sources.graphs import TURN_CHAIN, graph, plain

#: Arcs of one partition's graph, at most: it is closed in the memory of one worker.
UDTF_LIMIT = 100_000


def register(spark: SparkSession, name: str, edges: DataFrame, **options) -> DataFrame:
    """The view closure_<name> over the closure of the arcs."""
    found = hybrid_closure(edges, **options)
    found.createOrReplaceTempView(f"closure_{name}")
    return found


@udtf(returnType="g bigint, src bigint, dst bigint")
class ReachLocal:
    """SELECT * FROM reach_local(TABLE(arcs) PARTITION BY g): arcs are rows (g, src, dst), a graph for each g."""

    def __init__(self):
        self.g, self.arcs = None, []

    def eval(self, row):
        self.g = row["g"]
        self.arcs.append((row["src"], row["dst"]))
        if len(self.arcs) > UDTF_LIMIT:
            raise TooLarge(f"more than {UDTF_LIMIT} arcs in a partition")

    def terminate(self):
        import numpy as np

        from reachlab.operators import kernels

        if not self.arcs:
            return
        src, dst = np.asarray(self.arcs, np.int64).T
        ids, succ = kernels.indexed(src, dst)
        for v, bits in enumerate(kernels.closure_sets(succ)):
            for u in kernels.members(bits):
                yield self.g, int(ids[v]), int(ids[u])


def entries() -> dict[str, tuple[Callable, str | None]]:
    def local(spark: SparkSession, sf_dir: str) -> DataFrame:
        spark.udtf.register("reach_local", ReachLocal)
        arcs = graph(spark, sf_dir, TURN_CHAIN)
        return spark.sql("SELECT g, src, dst FROM reach_local(TABLE(SELECT src DIV 100 AS g, src, dst FROM {arcs}) PARTITION BY g)", arcs=arcs)

    def view(spark: SparkSession, sf_dir: str) -> DataFrame:
        register(spark, "turns", graph(spark, sf_dir, TURN_CHAIN))
        return spark.sql("SELECT src, count(*) AS n FROM closure_turns GROUP BY src")

    closed = f"WITH RECURSIVE e AS ({plain(TURN_CHAIN)}), tc(src, dst) AS (SELECT src, dst FROM e UNION SELECT tc.src, e.dst FROM tc JOIN e ON tc.dst = e.src)"
    return {"udtf_reach_local": (local, f"{closed} SELECT src // 100 AS g, src, dst FROM tc"), "sql_closure_view": (view, f"{closed} SELECT src, count(*) AS n FROM tc GROUP BY src")}
