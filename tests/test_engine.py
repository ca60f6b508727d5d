"""Closures, path values, costs and simulators against plain versions; worked examples; traps."""

import random

import pytest
from pyspark.sql import functions as F

from reachlab.operators import condense, hybrid, iterative, kernels, matrix, pathalg, relation, selection
from reachlab.plans import blocking, experiments, iocost, simulate
from reachlab.schemas import CyclicGraph, GraphError, Infeasible, TooLarge, require
from reachlab.session import Growing, materialize
from reachlab.queries import queries
from reachlab.sources import files, graphs
from reachlab.sources.graphs import random_dag_sql, random_digraph_sql
from reachlab.streaming import arcs as streaming

TWO_CYCLES = [(1, 2), (2, 1), (2, 3), (3, 4), (4, 3), (5, 5)]


def edges(spark, pairs):
    return spark.createDataFrame(pairs, "src bigint, dst bigint")


def close(pairs):
    nodes, total = {x for p in pairs for x in p}, set(pairs)
    for k in nodes:
        total |= {(a, d) for a, b in total if b == k for c, d in total if c == k}
    return total


def rows(df):
    found = [tuple(r) for r in df.select("src", "dst").collect()]
    assert len(found) == len(set(found))
    return set(found)


def random_graph(seed, n, p, acyclic):
    rng = random.Random(seed)
    return [(i, j) for i in range(n) for j in range(i if acyclic else n) if rng.random() < p]


@pytest.mark.parametrize("seed", range(40))
def test_kernels_and_simulators(seed):
    rng = random.Random(seed)
    n, p = rng.choice([1, 4, 12, 30]), rng.choice([0.05, 0.2, 0.5])
    dag = [[j for j in range(i) if rng.random() < p] for i in range(n)]
    any_graph = [[j for j in range(n) if rng.random() < p] for _ in range(n)]
    for g in (dag, any_graph):
        truth = kernels.closure_sets(g)
        assert truth == kernels.two_pass_rows(g) == kernels.column_order(g)
        for kind in ("column", "two_pass", "blocked_row", "blocked_column"):
            assert kernels.in_order(g, kernels.element_order(n, kind, 3)) == truth
        memory = rng.choice([2 * n + 2, 5 * n + 4, 100 * n])
        assert simulate.two_pass_strips(g, memory).closure == truth == simulate.grid(g, memory).closure
    truth = kernels.closure_sets(dag)
    n_arcs, n_closure = sum(map(len, dag)), sum(s.bit_count() for s in truth)
    runs = [simulate.strips(dag, memory, hybrid=h, marking=m, immediate=i, buffer_previous=b, load_fraction=f) for h in (True, False) for m in (True, False) for i in (True, False) for b in (True, False) for f in (1e-9, 0.3)]
    for c in runs:
        assert c.closure == truth and c.r_i == n_arcs and c.w_i == n_closure and c.sort_reads + c.sort_writes == 2 * n_arcs
    for c in (simulate.depth_first(dag, memory, b, m, o, d) for b in (True, False) for m in (True, False) for o in ("asc", "desc", "arrival") for d in (True, False)):
        assert c.closure == truth and c.excess_reads >= 0 and c.excess_writes >= 0
    for g in (dag, any_graph):
        order = list(range(n))
        rng.shuffle(order)
        mixed = [[] for _ in range(n)]
        for v in range(n):
            mixed[order[v]] = [order[u] for u in g[v]]
        walk = []
        assert kernels.depth_first_closure(mixed, walk) == kernels.closure_sets(mixed)
        assert len(walk) <= sum(map(len, mixed))
    two, basic = [], []
    kernels.two_pass_rows(dag, two)
    assert kernels.basic_hybrid(dag, trace=basic) == truth and set(basic) <= set(two)


def test_worked_examples():
    chain = [[], [0], [1], [1, 2]]  # rows 1 to 4: 2->1, 3->2, 4->2, 4->3
    trace = []
    assert kernels.basic_hybrid(chain, trace=trace) == [0, 1, 3, 7] and trace == [(1, 0), (2, 1), (3, 2)]
    arbitrary, trace = [[1], [], [0], [0, 2]], []
    kernels.two_pass_rows(arbitrary, trace)
    assert trace == [(2, 0), (2, 1), (3, 0), (3, 1), (3, 2), (0, 1)]
    triangle = [[], [], [1], [1, 2]]
    twice = simulate.depth_first(triangle, 1000, child_order="asc").unions
    once = simulate.depth_first(triangle, 1000, child_order="desc").unions
    assert (twice, once) == (3, 2)
    shared = [[], [0], [1], [1], [1]]
    assert simulate.strips(shared, 50, load_fraction=1e-9).r_j == 3
    assert simulate.strips(shared, 50, load_fraction=0.1).r_j == 1  # strips {1, 2, 3} and {4, 5}: the set of 2 is fetched once
    marked = [[], [0], [], [1], [1, 3]]
    trace = []
    kernels.basic_hybrid(marked, trace=trace)
    assert (4, 1) not in trace and (4, 3) in trace
    buffered = [[], [0], [], [1], [1]]
    assert simulate.depth_first(buffered, 1000, buffering=True).r_j < simulate.depth_first(buffered, 1000, buffering=False).r_j


def test_orders(spark):
    def derived(kind):
        order = spark.createDataFrame([(p, i, j) for p, (i, j) in enumerate(kernels.element_order(6, kind, 2))], "pos int, i int, j int")
        return matrix.order_violations(order).where("i != j OR k != j").isEmpty()

    assert [derived(k) for k in ("column", "two_pass", "blocked_row", "blocked_column", "hybrid")] == [True] * 4 + [False]


@pytest.mark.parametrize("seed", [1, 2])
def test_all_closures_agree(spark, seed):
    dag, any_graph = random_graph(seed, 14, 0.2, True), random_graph(seed, 12, 0.12, False) + [(3, 3)]
    e, g = materialize(edges(spark, dag)), materialize(edges(spark, any_graph))
    truth = close(dag)
    for found in (hybrid.basic_hybrid(e), hybrid.basic_hybrid(e, immediate=False, marking=False), hybrid.hybrid_closure(e, strips=3), hybrid.hybrid_closure(e, strips=3, marking="none", buffer_previous=True), matrix.grid_closure(e, 5, triangular=True), iterative.recursive_sql_closure(e)):
        assert rows(found) == truth
    truth = close(any_graph)
    for found in (hybrid.hybrid_closure(g, strips=2), iterative.semi_naive_closure(g, "left"), iterative.logarithmic_closure(g), matrix.pivot_closure(g, 5), matrix.grid_closure(g, 5, streamed=True), matrix.blocked_column(g, 4), matrix.in_element_order(g, "two_pass"), matrix.depth_first_closure(g)):
        assert rows(found) == truth


def test_strips_mark_on_both_sides(spark):
    """Three strips of four rows: which arcs cause unions follows from the closure, separately inside and outside."""
    for seed in range(4):
        pairs = random_graph(seed, 12, 0.45, True)
        truth = close(pairs)
        e = materialize(edges(spark, pairs))
        ranks = spark.createDataFrame([(v, v + 1) for v in range(12)], "node bigint, rank bigint")
        for marking in ("split", "none"):
            trace = []
            found = hybrid.blocked_hybrid(e, blocking.fixed_blocks(ranks, 4), marking=marking, part_bytes=2, trace=trace)
            assert rows(found) == truth
            for t in trace:
                own = {(i, k) for i, k in pairs if i // 4 == t["block"]}
                for side, arcs in (("inside", {a for a in own if a[1] // 4 == t["block"]}), ("outside", {a for a in own if a[1] // 4 < t["block"]})):
                    kept = {(i, k) for i, k in arcs if marking == "none" or not any((j, k) in truth for x, j in arcs if x == i)}
                    assert (t[side], t[f"unions_{side}"]) == (len(arcs), len(kept))
                    if side == "outside":
                        assert t["fetched"] == len({k for _, k in kept})
            assert sum(t["inside"] > 0 for t in trace) >= 2 and sum(t["outside"] > 0 for t in trace) >= 2


def test_default_has_several_strips_and_large_ones_are_split(spark):
    pairs = random_graph(7, 40, 0.2, True)
    e, truth = materialize(edges(spark, pairs)), close(pairs)
    trace = []
    assert rows(hybrid.hybrid_closure(e, trace=trace)) == truth
    assert len(trace) >= 2 and trace[-1]["unions_outside"] < trace[-1]["outside"] and trace[0]["unions_inside"] < trace[0]["inside"]
    for options in ({"strip_rows": 10}, {"strip_arcs": 40}, {"strip_rows": 10, "part_bytes": 4, "buffer_previous": True}, {"strip_rows": 10, "immediate": False, "marking": "none"}, {"strip_rows": 10, "marking": "global"}):
        trace = []
        assert rows(hybrid.hybrid_closure(e, trace=trace, **options)) == truth
        assert len(trace) >= 40 // 10
    hub = [(500, j) for j in range(300)] + [(j, j - 1) for j in range(1, 300, 2)]
    assert rows(hybrid.hybrid_closure(materialize(edges(spark, hub)), strip_arcs=50)) == close(hub)


def written(spark, folder):
    from pathlib import Path

    return {p: spark.read.parquet(str(p)).count() for p in Path(folder).iterdir()}


def test_loops_write_each_pair_once(spark, monkeypatch):
    made = []

    class Kept(Growing):
        def __init__(self, *a):
            super().__init__(*a)
            made.append(self)

    pairs = random_graph(11, 25, 0.12, True)
    e, truth = materialize(edges(spark, pairs)), close(pairs)
    some = spark.createDataFrame([(v,) for v in range(25)], "node bigint")
    for module, run, size in (
        (iterative, lambda: iterative.semi_naive_closure(e), len(truth)),
        (iterative, lambda: iterative.logarithmic_closure(e), len(truth)),
        (iterative, lambda: iterative.hops(e), len(truth)),
        (pathalg, lambda: pathalg.path_counts(e), len(truth)),
        (hybrid, lambda: hybrid.basic_hybrid(e), len(truth)),
        (hybrid, lambda: hybrid.hybrid_closure(e, strips=3), len(truth)),
        (matrix, lambda: matrix.pivot_closure(e, 6), len(truth)),
        (matrix, lambda: matrix.grid_closure(e, 6), len(truth)),
    ):
        monkeypatch.setattr(module, "Growing", Kept)
        made.clear()
        assert rows(run()) == truth
        assert sum(spark.read.parquet(p).count() for g in made for p in g.parts) == size
    monkeypatch.setattr(selection, "Growing", Kept)
    made.clear()
    assert rows(selection.closure_from(e, some)) == truth
    assert sum(spark.read.parquet(p).count() for g in made for p in g.parts) <= len(truth) + 25


def test_long_chains_in_one_task_are_bounded(spark):
    """A long chain's pairs leave in pieces, and more nodes than the sets may have are refused."""
    chain = materialize(spark.range(1, 3001).select(F.col("id").alias("src"), (F.col("id") - 1).alias("dst")))
    assert kernels.close_in_one_task(chain).count() == 3000 * 3001 // 2
    with pytest.raises(Exception, match="may have sets"):
        kernels.close_in_one_task(spark.range(1, 60_001).select(F.col("id").alias("src"), (F.col("id") - 1).alias("dst"))).count()
    assert hybrid.hybrid_closure(chain, strip_rows=700).count() == 3000 * 3001 // 2


def test_orders_of_the_first_pass(spark):
    e = materialize(edges(spark, random_graph(5, 15, 0.15, False)))
    found = {}
    for order in ("layer", "dfs"):
        placed = condense.first_pass(e, order)
        found[order] = {(r.node, r.comp) for r in placed.collect()}
        dag = condense.condense(e, placed)
        ranks = placed.where("node = comp").select("node", "rank")
        assert condense.is_lower_triangular(dag, ranks)
        assert sorted(r.rank for r in ranks.collect()) == list(range(1, ranks.count() + 1))
    assert found["layer"] == found["dfs"] == {(r.node, r.comp) for r in condense.first_pass(e, "layer", 0).collect()}
    with pytest.raises(TooLarge):
        condense.first_pass(edges(spark, random_graph(5, 15, 0.15, True)), "dfs", 3)


def test_given_orders(spark):
    e, truth = materialize(edges(spark, random_graph(3, 9, 0.2, False))), close(random_graph(3, 9, 0.2, False))
    order = lambda pairs: spark.createDataFrame([(p, i, j) for p, (i, j) in enumerate(pairs)], "pos int, i int, j int")
    assert rows(matrix.in_given_order(e, order(kernels.element_order(9, "blocked_column", 4)))) == truth
    with pytest.raises(GraphError):
        matrix.in_given_order(e, order(kernels.element_order(9, "hybrid")))


def test_levels_have_a_last_one(spark):
    chain = edges(spark, [(k + 1, k) for k in range(6)])
    assert pathalg.bom_levels(chain, 6).count() == 6 == pathalg.bom_levels(chain, 6, max_levels=6).count()
    with pytest.raises(GraphError, match="levels"):
        pathalg.bom_levels(chain, 6, max_levels=3)
    with pytest.raises(GraphError, match="levels"):
        pathalg.bom_levels(edges(spark, [(1, 2), (2, 1)]), 1, max_levels=20)
    assert pathalg.bom_levels(chain, 99).count() == 0


def test_components_without_the_local_kernel(spark):
    e = materialize(edges(spark, TWO_CYCLES))
    found = {(r.node, r.comp, r.comp_size, r.cyclic) for r in condense.scc(e, local_limit=0).collect()}
    assert found == {(1, 1, 2, True), (2, 1, 2, True), (3, 3, 2, True), (4, 3, 2, True), (5, 5, 1, True)}
    assert rows(hybrid.hybrid_closure(e, strips=1)) == close(TWO_CYCLES)
    assert {(r.node, r.layer) for r in condense.layers(edges(spark, [(3, 2), (2, 1), (3, 1)]), 0).collect()} == {(1, 0), (2, 1), (3, 2)}
    for limit in (0, 100):
        with pytest.raises(Exception, match="acyclic"):
            condense.layers(e, limit).collect()


def test_edge_cases(spark):
    none = edges(spark, [])
    assert hybrid.hybrid_closure(none).count() == 0 and iterative.semi_naive_closure(none).count() == 0
    assert rows(hybrid.hybrid_closure(edges(spark, [(7, 7)]))) == {(7, 7)}
    assert rows(hybrid.hybrid_closure(edges(spark, [(2, 1), (2, 1)]), reflexive=True)) == {(2, 1), (1, 1), (2, 2)}
    complete = [(i, j) for i in range(8) for j in range(i)]
    assert rows(hybrid.hybrid_closure(edges(spark, complete), strips=2)) == set(complete)


def test_traps(spark):
    e = edges(spark, [(1, None)])
    with pytest.raises(GraphError):
        relation.normalize_edges(e)
    assert relation.normalize_edges(e, on_null="drop").count() == 0
    quantities = spark.createDataFrame([(1, 0, 1), (2, 1, 1), (3, 2, 1), (3, 1, 5)], "src bigint, dst bigint, w bigint")
    found = {(r.src, r.dst): int(r.qty) for r in pathalg.bom_quantities(quantities).collect()}
    assert found == {(1, 0): 1, (2, 0): 1, (2, 1): 1, (3, 0): 6, (3, 1): 6, (3, 2): 1}
    with pytest.raises(GraphError, match="marking"):
        pathalg.path_values(quantities, pathalg.SUM_PRODUCT, marking=True)
    with pytest.raises(GraphError, match="cycles"):
        pathalg.bom_quantities(edges(spark, TWO_CYCLES).withColumn("w", F.lit(1)))
    with pytest.raises(TooLarge):
        kernels.close_in_one_task(edges(spark, TWO_CYCLES), limit=2)
    with pytest.raises(CyclicGraph):
        condense.topo_rank(edges(spark, [(1, 2)]), order="id")
    with pytest.raises(GraphError):
        require(e, src="string")
    huge = spark.createDataFrame([(k + 1, k, 10**9) for k in range(6)], "src bigint, dst bigint, w bigint")
    with pytest.raises(Exception, match="(?i)overflow|out.of.range|represented"):
        pathalg.bom_quantities(huge).collect()


def test_path_values_on_cycles(spark):
    arcs = spark.createDataFrame([(1, 2, 1), (2, 1, 1), (2, 3, 7), (1, 3, 20), (3, 4, 2)], "src bigint, dst bigint, w bigint")
    short = {(r.src, r.dst): r.val for r in pathalg.path_values(arcs, pathalg.SHORTEST).collect()}
    assert short[1, 3] == 8 and short[1, 4] == 10 and short[1, 1] == 2
    wide = {(r.src, r.dst): r.val for r in pathalg.path_values(arcs, pathalg.WIDEST).collect()}
    assert wide[1, 3] == 20 and wide[2, 4] == 2
    witness = {(r.src, r.dst): r.path for r in pathalg.path_witness(edges(spark, [(4, 3), (4, 2), (3, 1), (2, 1), (1, 0)])).collect()}
    assert witness[4, 0] == [4, 2, 1, 0]


def test_selections_and_costs(spark):
    pairs = random_graph(9, 16, 0.25, True)
    e, truth = materialize(edges(spark, pairs)), close(pairs)
    some = spark.createDataFrame([(15,), (9,)], "node bigint")
    assert rows(selection.closure_from(e, some)) == {p for p in truth if p[0] in (15, 9)}
    assert rows(selection.closure_to(e, some)) == {p for p in truth if p[1] in (15, 9)}
    tc = materialize(hybrid.hybrid_closure(e))
    kept = {(i, k) for i, k in pairs if not any((j, k) in truth for a, j in pairs if a == i)}
    assert rows(hybrid.transitive_reduction(e, tc)) == kept
    size = lambda v: sum(a == v for a, _ in truth)
    assert iocost.rj_basic(e, tc) == sum(size(k) for _, k in kept)
    blocked = iocost.rj_blocked(e, tc, F.floor(F.col("src") / 4), F.floor(F.col("dst") / 4))
    assert blocked <= iocost.rj_blocked(e, tc, F.floor(F.col("src") / 4), F.floor(F.col("dst") / 4), marking=False)
    succ = [sorted(j for i, j in pairs if i == v) for v in range(16)]
    assert simulate.strips(succ, 10**6, load_fraction=1e-9).r_j == iocost.rj_basic(e, tc)
    assert blocking.greedy_cuts([3, 3, 3, 9, 1], 6) == [0, 0, 1, 2, 3]
    assert matrix.grid_block(1000) == 21 and iocost.feasible(1000, 5000, 400) and not iocost.feasible(100, 5000, 400)


def test_plan_of_the_hybrid_stays_in_the_jvm(spark):
    e = materialize(edges(spark, random_graph(3, 12, 0.3, True)))
    tc = materialize(hybrid.hybrid_closure(e))
    plan = iterative._compose(hybrid.unmarked(e, tc), tc)._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "CartesianProduct" not in plan


def test_sources_and_streaming(spark, tmp_path):
    pairs = random_graph(4, 12, 0.3, True)
    e = edges(spark, pairs)
    for mode in ("pairs", "arrays", "bitmaps"):
        files.write_closure(e, f"{tmp_path}/{mode}", mode)
        assert rows(files.read_closure(spark, f"{tmp_path}/{mode}", mode)) == set(pairs)
    made = files.random_dag(spark, 50, 2).collect()
    assert made == files.random_dag(spark, 50, 2, partitions=7).collect() and all(r.src > r.dst for r in made)
    old, new = pairs[: len(pairs) // 2], pairs[len(pairs) // 2 :]
    added = streaming.closure_insert(edges(spark, sorted(close(old))), edges(spark, new))
    assert rows(added) == close(pairs) - close(old)


def test_experiment_runs_are_exact_and_ordered(spark):
    out = {r.algo: r for r in experiments.normalised(experiments.sweep(spark, {"g": (60, 5, edges(spark, random_graph(5, 60, 0.15, True)))}, [("g", a, 400, {}) for a in ("hybrid", "blocked_row", "grid", "grid_triangular", "dfs", "blocked_row_two_pass")])).collect()}
    assert out["hybrid"].relative == 1 and out["blocked_row"].relative >= 1 and out["grid"].relative > 1
    assert out["blocked_row_two_pass"].total >= out["blocked_row"].total


def test_selected_nodes_have_no_upper_bound(spark, tmp_path):
    """Part keys beyond 2,000: arcs 9083 -> 8007 and 8007 -> 3."""
    lines = [(0, 1, 9083), (0, 2, 8007), (1, 1, 8007), (1, 2, 3)]
    spark.createDataFrame(lines, "l_orderkey bigint, l_linenumber int, l_partkey bigint").write.parquet(f"{tmp_path}/lineitem.parquet")
    q = queries()
    assert {tuple(r) for r in q["closure_from"](spark, str(tmp_path)).collect()} == {(9083, 8007), (9083, 3)}
    assert {tuple(r) for r in q["where_used"](spark, str(tmp_path)).collect()} == {(9083, 8007)}


SURVEYED = {
    "random": (random_dag_sql(500, 2), 988, 15_148), "dense": (random_dag_sql(500, 20), 9_170, 105_426), "digraph": (random_digraph_sql(500, 1), 499, 20_564),
    "order_bom": (graphs.ORDER_BOM, 44_438, 1_884_035), "line12": (graphs.LINE12, 2_442, 6_504), "nation": (graphs.NATION_TRADE, 116, 575), "users": (None, 1_878, 22_500),
    "events": (graphs.EVENT_CHAIN, 9_850, 333_624), "turns": (graphs.TURN_CHAIN, 436, 1_350), "copies": (graphs.COPY_RING, None, 317), "knn": (2, 1_000, 105_738), "knn_dag": (-5, 1_246, 7_006),
    "containment": (graphs.CONTAINMENT, 76_470, None),
}


def test_workloads_have_the_surveyed_sizes(spark):
    """Arcs and pairs of each graph at sf0.01, counted independently when the workloads were surveyed."""
    d = "/root/testdata/sf0.01"
    for name, (sql, n_arcs, n_pairs) in SURVEYED.items():
        arcs = materialize(graphs.user_handoff(spark, d) if sql is None else graphs.knn(spark, d, abs(sql), dag=sql < 0, block=200) if isinstance(sql, int) else graphs.graph(spark, d, sql))
        assert n_arcs in (None, arcs.where("src != dst").count()), name
        assert n_pairs is None or hybrid.hybrid_closure(arcs).count() == n_pairs, name
    line = materialize(graphs.graph(spark, d, graphs.LINE12))
    assert relation.nodes_of(line).count() == 1_744 and condense.layers(line).agg(F.max("layer")).first()[0] == 8


def test_streams_with_state(spark, tmp_path):
    pairs = [(g, g * 100 + i, g * 100 + j) for g in range(5) for i, j in random_graph(g, 9, 0.2, False)]
    random.Random(1).shuffle(pairs)
    for k in range(3):
        spark.createDataFrame(pairs[k::3], "g bigint, src bigint, dst bigint").coalesce(1).write.mode("append").parquet(f"{tmp_path}/arcs")
    stream = spark.readStream.schema("g bigint, src bigint, dst bigint").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/arcs")
    found = [tuple(r) for r in streaming._run(spark, streaming.stateful_reach(stream), "append").collect()]
    assert len(found) == len(set(found)) and set(found) == {(g, a, b) for g in range(5) for a, b in close([(i, j) for x, i, j in pairs if x == g])}


def test_costs_and_refusals():
    rng = random.Random(5)
    g = [[j for j in range(i) if rng.random() < 0.2] for i in range(40)]
    largest = max(s.bit_count() for s in kernels.closure_sets(g))
    for run in (simulate.strips, simulate.two_pass_strips):
        with pytest.raises(Infeasible):
            run(g, largest - 1)
    cost = simulate.strips(simulate.topological(g), 4 * largest)
    assert sum(t[2] for t in cost.trace) == cost.r_j and cost.duplicates >= 0
    assert len({(row, j) for row, j, _ in cost.trace}) == len(cost.trace)  # a strip fetches a set once
    small, large = simulate.two_pass_strips(simulate.shuffled(g), 2 * largest, 0.9), simulate.two_pass_strips(simulate.shuffled(g), 10**6, 1.0)
    assert small.closure == large.closure and small.reblock_reads > 0 == large.reblock_reads
    sizes = {o: simulate.strips(simulate.topological(g, o), 4 * largest).w_i for o in ("layer", "dfs", "id", "random")}
    assert len(set(sizes.values())) == 1


def test_infeasible_configurations_are_rejected(spark):
    e = edges(spark, random_graph(5, 60, 0.15, True))
    rows_ = {r.memory: r for r in experiments.sweep(spark, {"g": (60, 5, e)}, [("g", "hybrid", m, {}) for m in (10, 200, 0, 10**6)]).collect()}
    assert not rows_[10].feasible and rows_[10].total is None and not rows_[10**6].feasible and rows_[200].feasible
    assert sum(r.feasible for r in rows_.values()) == 2


def test_late_events_are_counted_or_dropped(spark):
    """600 hours, an event of one of 5 users in each. Held back: ids under 40 (windows long closed) and over 590 (still open)."""
    from datetime import datetime, timedelta

    hours = [(k, datetime(2024, 1, 1) + timedelta(hours=k), k % 5) for k in range(600)]
    events = spark.createDataFrame([(*r, "view", 1.0, "{}") for r in hours], streaming.EVENT_DDL)
    held = "event_id in (0, 13, 39, 591, 597)"
    found = streaming.late_counts(spark, events, held).first()
    batch = {(k // 6, user) for k, _, user in hours if k not in (0, 13, 39)}
    assert (found.counted, found.dropped, found.windows) == (597, 3, len(batch))
    assert streaming.late_counts(spark, events, "event_id = 597").first().dropped == 0


def test_graphs_take_whole_tables(spark, tmp_path):
    """Part keys over 300, customers over 200, events of two days, and the parts of orders."""
    from datetime import datetime

    def write(name, data, schema):
        spark.createDataFrame(data, schema).write.parquet(f"{tmp_path}/{name}.parquet")

    write("lineitem", [(7, 900, 900, 1.0), (7, 400, 2, 2.0), (7, 400, 2, 3.0), (8, 400, 5, 1.0), (8, 350, 350, 1.0)], "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_quantity double")
    write("events", [(1, datetime(2024, 1, 1), 5), (2, datetime(2024, 1, 2), 5), (3, datetime(2024, 1, 9), 5)], "event_id bigint, ts timestamp_ntz, user_id bigint")
    write("region", [(0,)], "r_regionkey int")
    write("nation", [(3, 0)], "n_nationkey int, n_regionkey int")
    write("customer", [(555, 3)], "c_custkey bigint, c_nationkey int")
    write("orders", [(7, 555), (8, 555)], "o_orderkey bigint, o_custkey bigint")
    q = queries()

    def run(name):
        return {tuple(r) for r in q[name](spark, str(tmp_path)).collect()}

    assert run("normalize_edges") == {(900, 900, 1), (400, 2, 5), (400, 5, 1), (350, 350, 1)} and run("self_loops") == {(900,), (350,)}
    assert run("closure_order_bom") == close([(900, 400), (400, 350)])
    assert run("closure_events_day") == close([(3, 2), (2, 1)])
    tree = [(1, 103), (103, 1555), (1555, 10000007), (1555, 10000008), (10000007, -901), (10000007, -401), (10000008, -401), (10000008, -351)]
    assert run("closure_containment") == close(tree) and run("containment_rollup") == {(1, 2), (2, 3)}


def test_pieces_of_a_large_graph_are_walked_side_by_side(spark, monkeypatch):
    """Beyond the limit of one walk: no layer of many small pieces is peeled as a round of its own, cycles included."""

    def peeled(*_):
        raise AssertionError("peeled layer by layer")

    monkeypatch.setattr(condense, "layers", peeled)
    pairs = [(p * 100 + i, p * 100 + j) for p in range(5) for i, j in random_graph(p, 9, 0.25, p % 2 == 0)] + [(901, 901), (950, 951)]
    e, trace = materialize(edges(spark, pairs)), []
    assert rows(hybrid.hybrid_closure(e, local_limit=25, trace=trace)) == close(pairs)
    assert len(trace) > 1 and not any(t["outside"] for t in trace)
    found = {(r.node, r.piece) for r in condense.pieces(e, flat_limit=3).collect()}
    assert found == {(r.node, r.piece) for r in condense.pieces(e).collect()} and {p for _, p in found} >= {901, 950}


def test_arcs_to_nodes_without_arcs_are_not_closed(spark, monkeypatch):
    """Orders to parts: nothing is fetched, so nothing is set up as bit sets; a row above them still fetches."""
    pairs = [(i, j) for i in range(20, 40) for j in range(20) if (i * j) % 3 == 1]
    ranks = spark.createDataFrame([(v, v + 1) for v in range(41)], "node bigint, rank bigint")
    more = [*pairs, (40, 39), (40, 22)]
    assert rows(hybrid.blocked_hybrid(materialize(edges(spark, more)), blocking.fixed_blocks(ranks, 10))) == close(more)

    def closed(*_):
        raise AssertionError("closed by bit sets")

    monkeypatch.setattr(hybrid, "_close", closed)
    assert rows(hybrid.blocked_hybrid(materialize(edges(spark, pairs)), blocking.fixed_blocks(ranks, 10))) == set(pairs)


def test_a_large_piece_in_the_order_of_its_numbers_is_not_walked(spark, monkeypatch):
    def peeled(*_):
        raise AssertionError("peeled layer by layer")

    monkeypatch.setattr(condense, "layers", peeled)
    pairs = [(k + 1, k) for k in range(30)] + [(100 + k, 101 + k) for k in range(20)] + [(200, 201)]
    assert rows(hybrid.hybrid_closure(materialize(edges(spark, pairs)), local_limit=9, strip_rows=8)) == close(pairs)


def test_costs_and_orders_come_from_the_tables(spark, tmp_path):
    """Four line numbers, three orders, a supplier of three parts: results that constants can't give."""
    def write(name, data, schema):
        spark.createDataFrame(data, schema).write.parquet(f"{tmp_path}/{name}.parquet")

    write("lineitem", [(p, 5, k) for k, p in enumerate((7, 8, 9, 9), 1)], "l_partkey bigint, l_suppkey bigint, l_linenumber int")
    write("orders", [(3, 1000.9), (7, 100.0), (0, 4.0)], "o_orderkey bigint, o_totalprice double")
    q = queries()
    run = lambda name: {tuple(r) for r in q[name](spark, str(tmp_path)).collect()}
    assert run("grid_block_size") == {(m, matrix.grid_block(m)) for m in (1000, 100, 4)}
    values = [(m,) for b in range(1, 60) for m in (2 * b * b + 2 * b - 1, 2 * b * b + 2 * b)]
    assert all(r.side == matrix.grid_block(r.m) for r in spark.createDataFrame(values, "m bigint").withColumn("side", matrix.grid_block_of(F.col("m"))).collect())
    assert run("io_bounds") == {(3, 0, 0)}
    assert run("order_check") == {("column", True), ("two_pass", True), ("blocked_row", True), ("blocked_column", True), ("hybrid", False)}
    drawn = run("src_random_dag")
    assert drawn == {(v, u) for v in (3, 7, 0) for u in files.drawn(0, v, 3)} and {v for v, _ in drawn} == {3, 7}


def test_recursive_closure_has_no_row_limit(spark):
    """More walks than the engine's limit, which is as before afterwards."""
    spark.conf.set("spark.sql.cteRecursionRowLimit", "50")
    try:
        chain = [(k + 1, k) for k in range(20)]
        assert rows(iterative.recursive_sql_closure(edges(spark, chain))) == close(chain)
        assert spark.conf.get("spark.sql.cteRecursionRowLimit") == "50"
    finally:
        spark.conf.unset("spark.sql.cteRecursionRowLimit")


def test_neighbours_are_found_without_sorting_all(spark, tmp_path):
    """Ties at the last place go to smaller numbers; a sort sees few values of a row; a vector of zeros has no neighbours."""
    vectors = [[0.0, 0.0] if v == 5 else [1.0, float(v % 3)] for v in range(40)]
    spark.createDataFrame(list(enumerate(vectors)), "vec_id bigint, embedding array<float>").write.parquet(f"{tmp_path}/embeddings.parquet")
    want = {(a, b) for a in range(40) if a != 5 for b in [b for b in range(40) if b not in (a, 5) and b % 3 == a % 3][:3]}
    assert rows(graphs.knn(spark, str(tmp_path), 3)) == rows(graphs.knn(spark, str(tmp_path), 3, block=7)) == want
    assert graphs.KNN_ROWS * graphs.KNN_BLOCK * 8 <= 64 << 20


def test_pairs_of_a_component_are_rows_of_a_loop(spark, monkeypatch):
    """The pairs of a component come from arrays of its members, chunks of them included; a join that makes each of them
    took minutes for a component of 90,000 nodes."""
    monkeypatch.setattr(condense, "RANGE", 3)
    ring = [(i, (i + 1) % 8) for i in range(8)]
    assert rows(hybrid.hybrid_closure(edges(spark, ring))) == {(a, b) for a in range(8) for b in range(8)}
    more = ring + [(7, 20), (20, 21), (21, 30), (22, 20), (23, 23), (30, 31), (31, 32), (32, 33), (33, 30), (33, 40), (23, 0)]
    assert rows(hybrid.hybrid_closure(edges(spark, more))) == close(more)
    plan = hybrid.hybrid_closure(edges(spark, ring))._jdf.queryExecution().executedPlan().toString()
    assert "Generate explode(members" in plan and "Union" not in plan


def test_pieces_are_closed_without_a_first_pass_over_all(spark, monkeypatch):
    """Beyond the limit of one walk: small pieces (cycles and loops too) are closed whole, larger ones that their numbers
    sort as a strip by parts of its columns, and only what is left goes through strips of the whole graph."""
    first_pass = condense.first_pass_by_pieces
    small = [(p * 100 + i, p * 100 + j) for p in range(8) for i, j in random_graph(p, 9, 0.25, p % 2 == 0)] + [(901, 901), (951, 950), (-8, -3)]
    down = [(1000 + i, 1000 + j) for i in range(30) for j in range(i) if (i * 7 + j) % 5 == 0 or i == j + 1]
    up = [(2000 + k, 2001 + k) for k in range(25)]
    mixed = [(3000 + k, 3001 + k) for k in range(25)] + [(3025, 3000), (3025, 3040), (3041, 3040)]

    def refused(*_):
        raise AssertionError("strips of the whole graph")

    monkeypatch.setattr(hybrid, "WHOLE_ROWS", 12)
    monkeypatch.setattr(condense, "first_pass_by_pieces", refused)
    monkeypatch.setattr(hybrid, "PART_BYTES", 16)
    e = materialize(edges(spark, small + down + up))
    assert rows(hybrid.hybrid_closure(e, local_limit=70)) == close(small + down + up)
    monkeypatch.setattr(condense, "first_pass_by_pieces", first_pass)
    monkeypatch.setattr(kernels, "LIST_ROWS", 7)
    e = materialize(edges(spark, small + down + mixed))
    nodes = {(x, x) for p in small + down + mixed for x in p}
    assert rows(hybrid.hybrid_closure(e, local_limit=20, reflexive=True)) == close(small + down + mixed) | nodes
    monkeypatch.setattr(kernels, "FLAT_LIMIT", 30)
    assert rows(hybrid.hybrid_closure(e, local_limit=70)) == close(small + down + mixed)


def test_rounds_are_counted_without_a_second_run(spark, monkeypatch):
    """Pairs made follow from those written: the trace is as if each round were made and counted, and no closure of the
    comparison is run twice for it."""

    def plain(pairs, step):
        total, delta, out = set(pairs), set(pairs), []
        while delta:
            made = step(total, delta)
            delta = set(made) - total
            total |= delta
            out.append((len(out) + 1, len(made), len(delta), len(made) - len(delta)))
        return out

    join = lambda left, right: [(a, d) for a, b in left for c, d in right if b == c]
    pairs = sorted(set(random_graph(3, 14, 0.12, False)))
    e = materialize(edges(spark, pairs))
    for run, step in ((iterative.semi_naive_closure, lambda t, d: join(d, pairs)), (lambda e, trace: iterative.semi_naive_closure(e, "left", trace), lambda t, d: join(pairs, d)), (iterative.logarithmic_closure, lambda t, d: join(t, t))):
        trace = []
        assert rows(run(e, trace=trace)) == close(pairs)
        assert [tuple(t.values()) for t in trace] == plain(pairs, step)

    calls = []
    for name in ("semi_naive_closure", "logarithmic_closure"):
        monkeypatch.setattr(iterative, name, lambda *a, f=getattr(iterative, name), **k: calls.append(f) or f(*a, **k))
    monkeypatch.setattr(hybrid, "hybrid_closure", lambda e, trace=None: e)
    monkeypatch.setattr(experiments, "graph", lambda *_: e)
    found = experiments.iterative_vs_direct(spark, "").where("algo != 'hybrid'").collect()
    assert len(calls) == len(found) == 6
    assert {(r.rounds, r.produced, r.duplicates, r.pairs) for r in found if r.algo == "logarithmic"} == {(len(t := plain(pairs, lambda t, d: join(t, t))), sum(x[1] for x in t), sum(x[3] for x in t), len(close(pairs)))}


def test_few_layers_are_closed_pair_by_pair(spark, monkeypatch):
    """Beyond the limit of one walk, in no order of numbers: a graph of few layers is closed without bit sets for all rows
    and columns where its closure is small, and with them, strips split up, where that is cheaper. A cycle has no layers."""
    at = {x: (x * 37) % 101 for x in range(60)}
    pairs = [(at[20 * k + i], at[20 * (k - 1) + (i * 3 + j) % 20]) for k in (1, 2) for i in range(20) for j in (0, 1)] + [(at[45], at[3])]
    e = materialize(edges(spark, pairs))
    layered = {(r.node, r.block) for r in condense.peeled(e, 5).collect()}
    assert layered == {(at[x], x // 20) for x in range(60)}
    assert condense.peeled(materialize(edges(spark, pairs + [(at[11], at[59])])), 5) is None

    def refused(*_):
        raise AssertionError("closed by bit sets")

    monkeypatch.setattr(hybrid, "WHOLE_ROWS", 4)
    monkeypatch.setattr(hybrid, "PAIR_COST", 0)
    blocks = condense.peeled(e, 5)
    assert rows(hybrid.blocked_hybrid(e, blocks, strip_rows=7, part_bytes=64, distinct=True)) == close(pairs)
    monkeypatch.setattr(hybrid, "PAIR_COST", 4)
    monkeypatch.setattr(hybrid, "_close", refused)
    assert rows(hybrid.hybrid_closure(e, local_limit=5)) == close(pairs)


def test_a_strip_of_a_small_closure_is_closed_as_it_is_marked(spark, monkeypatch):
    """Pieces too large to be closed whole, sorted by their numbers: no second pass by parts of the columns."""

    def refused(*_):
        raise AssertionError("closed by parts")

    down = [(1000 + i, 1000 + j) for i in range(30) for j in range(i) if (i * 7 + j) % 5 == 0 or i == j + 1]
    up = [(2000 + k, 2001 + k) for k in range(25)]
    monkeypatch.setattr(hybrid, "WHOLE_ROWS", 12)
    monkeypatch.setattr(hybrid, "_close", refused)
    e, own = materialize(edges(spark, down + up)), {(x, x) for p in down + up for x in p}
    assert rows(hybrid.hybrid_closure(e, local_limit=100)) == close(down + up)
    assert rows(hybrid.hybrid_closure(e, local_limit=100, reflexive=True)) == close(down + up) | own


def test_members_stream_by_for_all_sources_of_a_component(spark):
    """The sources are the side that is looked up in: each array of members is unrolled for one source after the other."""
    ring = [(i, (i + 1) % 8) for i in range(8)]
    closed = hybrid.hybrid_closure(edges(spark, ring))
    assert rows(closed) == {(a, b) for a in range(8) for b in range(8)}
    plan = closed._jdf.queryExecution().executedPlan().toString()
    assert "ShuffledHashJoin" in plan and "BuildLeft" in plan and "BuildRight" not in plan
