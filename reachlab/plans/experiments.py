"""The experiments: simulated costs over grids of configurations, one task for each.

A configuration names a graph, an algorithm, its options and the memory. Graphs travel as one row of arcs each, below a
size limit; configurations run in parallel. Every run checks its closure before its costs are believed.
"""

from __future__ import annotations

import json
import time
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from reachlab.operators import kernels
from reachlab.plans import iocost, simulate
from reachlab.schemas import COST_FIELDS, GraphError, Infeasible
from reachlab.sources.graphs import graph, random_dag_sql

SIM_LIMIT = 100_000
COST = "graph string, n bigint, degree bigint, memory bigint, algo string, options string, feasible boolean, n_arcs bigint, n_closure bigint, " + ", ".join(f"{f} bigint" for f in COST_FIELDS)
#: A memory that follows from the graph: a quarter of the closure, but two rows of all nodes at least.
QUARTER = 0
LOADS = (0.05, 0.1, 0.2, 0.5)
ALL = ("hybrid", "blocked_row", "blocked_row_two_pass", "dfs")


def simulate_one(succ: list[list[int]], algo: str, memory: int, options: dict) -> tuple[simulate.Cost, list[int]]:
    """Costs of one run, and the closure it should have ended with."""
    options = dict(options)
    order = options.pop("order", "layer")
    if algo in ("hybrid", "blocked_row"):
        if order == "hash":
            raise GraphError("strips of the hybrid need topological numbers")
        g = simulate.topological(succ, order)
        return simulate.strips(g, memory, hybrid=algo == "hybrid", **options), kernels.closure_sets(g)
    if algo == "grid_triangular":
        g = simulate.topological(succ, order)
        return simulate.grid(g, memory, triangular=True, **options), kernels.closure_sets(g)
    run = {"blocked_row_two_pass": simulate.two_pass_strips, "dfs": simulate.depth_first, "grid": simulate.grid}.get(algo)
    if run is None:
        raise GraphError(f"no simulator for {algo}")
    g = simulate.shuffled(succ)
    return run(g, memory, **options), kernels.closure_sets(g)


def _run_one(r: dict) -> dict:
    """A COST row. Where the memory is not feasible the costs are null: the closure would fit, or two sets would not."""
    if len(r["src"]) > SIM_LIMIT:
        raise GraphError(f"more than {SIM_LIMIT} arcs for a simulation")
    _, succ = kernels.indexed(np.asarray(r["src"], np.int64), np.asarray(r["dst"], np.int64))
    sizes = [s.bit_count() for s in kernels.closure_sets(succ)]
    memory = r["memory"] or max(2 * len(succ), sum(sizes) // 4)
    out = {c: r[c] for c in ("graph", "n", "degree", "algo", "options")} | {"memory": memory, "feasible": False, "n_arcs": sum(map(len, succ)), "n_closure": sum(sizes)}
    if iocost.feasible(memory, sum(sizes), max(sizes, default=0)):
        try:
            cost, truth = simulate_one(succ, r["algo"], memory, json.loads(r["options"]))
        except Infeasible:
            return out
        if cost.closure != truth:
            raise AssertionError(f"{r['algo']} on {r['graph']} did not end with the closure")
        out |= {"feasible": True} | {f: cost.record()[f] for f in COST_FIELDS}
    return out


def sweep(spark: SparkSession, graphs: dict[str, tuple[int, int, DataFrame]], configs: list[tuple[str, str, int, dict]]) -> DataFrame:
    """graphs: name to (n, degree, arcs); configs: (graph, algorithm, memory or QUARTER, options). One COST row per configuration."""
    arcs = None
    for name, (n, degree, df) in graphs.items():
        row = df.limit(SIM_LIMIT + 1).groupBy().agg(F.collect_list("src").alias("src"), F.collect_list("dst").alias("dst")).select(F.lit(name).alias("graph"), F.lit(n).cast("bigint").alias("n"), F.lit(degree).cast("bigint").alias("degree"), "src", "dst")
        arcs = row if arcs is None else arcs.unionByName(row)
    rows = spark.createDataFrame([(k, g, a, m, json.dumps(o, sort_keys=True)) for k, (g, a, m, o) in enumerate(configs)], "k bigint, graph string, algo string, memory bigint, options string")
    work = rows.join(arcs, "graph").repartition(min(64, len(configs)), "k")
    schema = pa.schema([(c.split()[0], {"string": pa.string(), "boolean": pa.bool_(), "bigint": pa.int64()}[c.split()[1]]) for c in COST.split(", ")])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for r in b.to_pylist():
                yield pa.RecordBatch.from_pylist([_run_one(r)], schema=schema)

    return work.mapInArrow(run, COST)


def _graphs(spark: SparkSession, sf_dir: str, sizes: list[tuple[int, int]]) -> dict[str, tuple[int, int, DataFrame]]:
    return {f"random({n},{d})": (n, d, graph(spark, sf_dir, random_dag_sql(n, d))) for n, d in sizes}


def _configs(sizes, algos, memories, **options) -> list[tuple[str, str, int, dict]]:
    """All algorithms on all graphs and memories; those that load strips with each share of the loading area."""
    out = []
    for n, d in sizes:
        for m in memories:
            for a in algos:
                loads = [{"load_fraction": f} for f in LOADS] if a in ("hybrid", "blocked_row", "blocked_row_two_pass") else [{}]
                out += [(f"random({n},{d})", a, m, {**options.get(a, {}), **o}) for o in loads]
    return out


def normalised(costs: DataFrame) -> DataFrame:
    """Totals relative to the hybrid on the same graph and memory (its best load fraction, as for the others)."""
    best = costs.where("feasible").groupBy("graph", "n", "degree", "memory", "algo").agg(F.min("total").alias("total"))
    base = best.where("algo = 'hybrid'").select("graph", "memory", F.col("total").alias("base"))
    return best.join(base, ["graph", "memory"]).select("graph", "n", "degree", "memory", "algo", "total", F.round(F.col("total") / F.col("base"), 4).alias("relative"))


def compare_total(spark: SparkSession, sf_dir: str, ns=(200, 500, 1000, 2000), ds=(2, 5, 10, 20), memory: int = QUARTER) -> DataFrame:
    """Hybrid, blocked row in one pass and two, and depth-first, by nodes and degree; memory a quarter of the closure."""
    sizes = [(n, d) for n in ns for d in ds]
    return normalised(sweep(spark, _graphs(spark, sf_dir, sizes), _configs(sizes, ALL, [memory])))


def compare_bom(spark: SparkSession, sf_dir: str, ns=(200, 500), ds=(2, 5, 10), memory: int = QUARTER) -> DataFrame:
    """The same for a bill of materials, where every path counts: no algorithm may mark."""
    sizes, plain = [(n, d) for n in ns for d in ds], {"marking": False}
    algos = (*ALL, "grid_triangular")
    return normalised(sweep(spark, _graphs(spark, sf_dir, sizes), _configs(sizes, algos, [memory], hybrid=plain, dfs=plain)))


def sort_share(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 10, 20), memory: int = QUARTER) -> DataFrame:
    costs = sweep(spark, _graphs(spark, sf_dir, [(n, d) for d in ds]), [(f"random({n},{d})", a, memory, {}) for d in ds for a in ("hybrid", "blocked_row")])
    return costs.select("graph", "algo", (F.col("sort_reads") + F.col("sort_writes")).alias("sort"), "total", F.round((F.col("sort_reads") + F.col("sort_writes")) / F.col("total"), 4).alias("share"))


def dfs_io(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 10, 20), memories=(1000, 2000, 5000)) -> DataFrame:
    """All costs of the depth-first walk."""
    return sweep(spark, _graphs(spark, sf_dir, [(n, d) for d in ds]), [(f"random({n},{d})", "dfs", m, {}) for d in ds for m in memories])


def grid_io(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 10), memories=(1000, 2000, 5000)) -> DataFrame:
    """All costs of the squares, on arbitrary and on sorted numbers."""
    return sweep(spark, _graphs(spark, sf_dir, [(n, d) for d in ds]), [(f"random({n},{d})", a, m, {}) for d in ds for m in memories for a in ("grid", "grid_triangular")])


def dynamic_io(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 10), memories=(1000, 2000, 5000)) -> DataFrame:
    """All costs of the hybrid with strips cut by load, by the share of the loading area."""
    return sweep(spark, _graphs(spark, sf_dir, [(n, d) for d in ds]), _configs([(n, d) for d in ds], ("hybrid",), memories))


def dfs_excess(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 10, 20), memories=(1000, 2000, 5000)) -> DataFrame:
    costs = dfs_io(spark, sf_dir, n, ds, memories)
    return costs.select("graph", "memory", "n_arcs", "n_closure", "excess_reads", "excess_writes", F.round(F.col("n_closure") / F.col("n_arcs"), 2).alias("expansion"))


def dfs_savings(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 20), memory: int = 2000) -> DataFrame:
    """What marking, buffering and both save in total, against neither."""
    configs = [(f"random({n},{d})", "dfs", memory, {"marking": m, "buffering": b}) for d in ds for m in (False, True) for b in (False, True)]
    costs = sweep(spark, _graphs(spark, sf_dir, [(n, d) for d in ds]), configs)
    name = {(False, False): "neither", (True, False): "by_marking", (False, True): "by_buffering", (True, True): "by_both"}
    total = [F.max(F.when(F.col("options") == json.dumps({"buffering": b, "marking": m}), F.col("total"))).alias(k) for (m, b), k in name.items()]
    wide = costs.groupBy("graph", "memory").agg(*total)
    return wide.select("graph", "memory", "neither", *[(F.col("neither") - F.col(k)).alias(f"saved_{k}") for k in ("by_marking", "by_buffering", "by_both")])


def compare_grid(spark: SparkSession, sf_dir: str, ns=(200, 500, 1000), ds=(2, 5, 10, 20), memory: int = QUARTER) -> DataFrame:
    sizes = [(n, d) for n in ns for d in ds]
    return normalised(sweep(spark, _graphs(spark, sf_dir, sizes), _configs(sizes, ("hybrid", "grid", "grid_triangular"), [memory])))


def memory_sweep(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 10, 20), memories=(1000, 1500, 2000, 3000, 5000, 8000)) -> DataFrame:
    sizes = [(n, d) for d in ds]
    return normalised(sweep(spark, _graphs(spark, sf_dir, sizes), _configs(sizes, ("hybrid", "grid", "grid_triangular"), memories)))


def passes_ablation(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 10), memory: int = QUARTER) -> DataFrame:
    sizes = [(n, d) for d in ds]
    return sweep(spark, _graphs(spark, sf_dir, sizes), _configs(sizes, ("blocked_row", "blocked_row_two_pass"), [memory])).select("graph", "algo", "options", "total", "r_i", "w_i", "r_j", "reblock_reads")


def hybrid_ablation(spark: SparkSession, sf_dir: str, n: int = 500, d: int = 10, memory: int = 4000) -> DataFrame:
    """Immediate successors, marking and blocking, each on and off; a strip of one row is no blocking."""
    configs = [(f"random({n},{d})", "hybrid", memory, {"immediate": i, "marking": m, "load_fraction": f}) for i in (False, True) for m in (False, True) for f in (1e-9, 0.1)]
    return sweep(spark, _graphs(spark, sf_dir, [(n, d)]), configs).select("graph", "options", "r_j", "reblock_reads", "total", "unions", "duplicates")


def buffer_ablation(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 10), memory: int = 5000) -> DataFrame:
    configs = [(f"random({n},{d})", "hybrid", memory, {"buffer_previous": b}) for d in ds for b in (False, True)]
    return sweep(spark, _graphs(spark, sf_dir, [(n, d) for d in ds]), configs).select("graph", "options", "r_j", "total")


def rj_by_algorithm(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 10), memory: int = 2000) -> DataFrame:
    configs = [(f"random({n},{d})", a, memory, {}) for d in ds for a in ("hybrid", "blocked_row", "dfs", "grid_triangular")]
    return sweep(spark, _graphs(spark, sf_dir, [(n, d) for d in ds]), configs).select("graph", "algo", "r_j", "total", "unions", "duplicates")


def sensitivity(spark: SparkSession, sf_dir: str, n: int = 500, d: int = 5, memory: int = 2000) -> DataFrame:
    """Share of the loading area, and order of children in the walk."""
    configs = [(f"random({n},{d})", "hybrid", memory, {"load_fraction": f}) for f in LOADS] + [(f"random({n},{d})", "dfs", memory, {"child_order": o}) for o in ("asc", "desc", "arrival")] + [(f"random({n},{d})", "dfs", memory, {"deferred": True})]
    return sweep(spark, _graphs(spark, sf_dir, [(n, d)]), configs).select("graph", "algo", "options", "r_j", "reblock_reads", "excess_reads", "excess_writes", "total", "unions")


def order_sensitivity(spark: SparkSession, sf_dir: str, n: int = 500, ds=(2, 5, 10), memory: int = QUARTER) -> DataFrame:
    """Strips under different topological numbers of the same graph."""
    configs = [(f"random({n},{d})", a, memory, {"order": o}) for d in ds for a in ("hybrid", "blocked_row") for o in ("layer", "dfs", "id", "random")]
    return sweep(spark, _graphs(spark, sf_dir, [(n, d) for d in ds]), configs).select("graph", "algo", "options", "r_j", "reblock_reads", "total")


def fetch_trace(spark: SparkSession, sf_dir: str, n: int = 120, d: int = 3) -> DataFrame:
    """(algo, pos, row, fetched, tuples): every set fetched, in order, with its size at that time; row is the first of the
    strip, or the one that grows."""

    def run(ids, succ) -> pa.Table:
        memory = max(2 * len(succ), sum(s.bit_count() for s in kernels.closure_sets(succ)) // 4)
        out: list[tuple] = []
        for algo in ALL:
            cost, _ = simulate_one(succ, algo, memory, {})
            out += [(algo, k, *t) for k, t in enumerate(cost.trace)]
        columns = list(zip(*out, strict=True))
        return pa.table([pa.array(columns[0], pa.string()), *(pa.array(c, pa.int64()) for c in columns[1:])], names=["algo", "pos", "row", "fetched", "tuples"])

    return kernels.in_one_task(graph(spark, sf_dir, random_dag_sql(n, d)), run, "algo string, pos bigint, row bigint, fetched bigint, tuples bigint")


def spark_cost(spark: SparkSession, run) -> dict:
    """What a computation cost the engine: jobs' stages, tasks, rows and bytes moved through shuffles, seconds."""
    sc = spark.sparkContext
    store = sc._jsc.sc().statusStore()
    listed = lambda: {(s.stageId(), s.attemptId()): s for s in _scala(store.stageList(None, False, False, sc._gateway.new_array(sc._jvm.double, 0), sc._jvm.java.util.ArrayList()))}
    before, began = set(listed()), time.time()
    pairs = run().count()
    seconds = time.time() - began
    sc._jsc.sc().listenerBus().waitUntilEmpty()
    new = [s for k, s in listed().items() if k not in before]
    return {"pairs": pairs, "stages": len(new), "tasks": sum(s.numCompleteTasks() for s in new), "shuffle_rows": sum(s.shuffleWriteRecords() for s in new), "shuffle_bytes": sum(s.shuffleWriteBytes() for s in new), "written_bytes": sum(s.outputBytes() for s in new), "seconds": seconds}


def _scala(seq) -> list:
    return [seq.apply(k) for k in range(seq.size())]


def iterative_vs_direct(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Rounds (or strips), pairs made and found again, and the engine's cost, of iterative closures and the hybrid."""
    from reachlab.operators import hybrid, iterative
    from reachlab.session import materialize
    from reachlab.sources.graphs import LINE12

    out = []
    for name, sql in (("line12", LINE12), ("random(500,2)", random_dag_sql(500, 2)), ("random(2000,2)", random_dag_sql(2000, 2))):
        edges = materialize(graph(spark, sf_dir, sql))
        for algo, run in (("semi_naive", iterative.semi_naive_closure), ("logarithmic", iterative.logarithmic_closure), ("hybrid", hybrid.hybrid_closure)):
            trace: list[dict] = []
            late: list = []
            if algo == "hybrid":  # its strips are counted by another run, as what they fetch is written down for that
                run(edges, trace=trace).count()
                cost = spark_cost(spark, lambda run=run, edges=edges: run(edges))
            else:
                cost = spark_cost(spark, lambda run=run, edges=edges, late=late: run(edges, late=late))
                trace = late[0]()
            out.append((name, algo, len(trace), sum(t.get("produced", 0) for t in trace) if algo != "hybrid" else None, sum(t.get("duplicates", 0) for t in trace) if algo != "hybrid" else None, *cost.values()))
    return spark.createDataFrame(out, "graph string, algo string, rounds int, produced bigint, duplicates bigint, pairs bigint, stages int, tasks int, shuffle_rows bigint, shuffle_bytes bigint, written_bytes bigint, seconds double")


def fetch_counts(spark: SparkSession, sf_dir: str, n: int = 200, d: int = 5) -> DataFrame:
    """Sets fetched by rows in two passes and by the basic hybrid, on the same topological numbers."""

    def run(ids, succ) -> pa.Table:
        g = simulate.topological(succ)
        two, basic = [], []
        kernels.two_pass_rows(g, two)
        sets = kernels.basic_hybrid(g, trace=basic)
        size = lambda t: sum(sets[j].bit_count() for _, j in t)
        return pa.table({"algo": ["two_pass_rows", "hybrid_basic"], "fetches": pa.array([len(two), len(basic)], pa.int64()), "tuples": pa.array([size(two), size(basic)], pa.int64()), "only_here": pa.array([len(set(two) - set(basic)), len(set(basic) - set(two))], pa.int64())})

    return kernels.in_one_task(graph(spark, sf_dir, random_dag_sql(n, d)), run, "algo string, fetches bigint, tuples bigint, only_here bigint")
