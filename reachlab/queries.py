"""All queries of the engine with the SQL they are checked against."""

from __future__ import annotations

from collections.abc import Callable

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from reachlab.functions import catalogue
from reachlab.operators import condense, hybrid, iterative, kernels, matrix, pathalg, relation, selection
from reachlab.plans import blocking, experiments, iocost
from reachlab.session import materialize
from reachlab.sources import files, graphs, sqlsurface
from reachlab.sources.graphs import graph, load_table, plain, random_dag_sql, random_digraph_sql
from reachlab.streaming import arcs as streaming

Query = Callable[[SparkSession, str], DataFrame]
_QUERIES: dict[str, Query] = {}
_SQL: dict[str, str] = {}

G = random_dag_sql(500, 2)
GQ = random_dag_sql(500, 2, weighted=True)
SMALL = random_dag_sql(60, 2)
CYCLIC = random_digraph_sql(500, 1)


def closure_sql(g: str) -> str:
    return f"WITH RECURSIVE e AS ({plain(g)}), tc(src, dst) AS (SELECT src, dst FROM e UNION SELECT tc.src, e.dst FROM tc JOIN e ON tc.dst = e.src) SELECT src, dst FROM tc"


def with_closure(g: str, select: str, more: str = "") -> str:
    return f"WITH RECURSIVE e AS ({plain(g)}), tc(src, dst) AS (SELECT src, dst FROM e UNION SELECT tc.src, e.dst FROM tc JOIN e ON tc.dst = e.src){more} {select}"


def with_paths(g: str, start: str, step: str, select: str) -> str:
    return f"WITH RECURSIVE e AS ({plain(g)}), p(src, dst, v) AS (SELECT src, dst, {start} FROM e UNION ALL SELECT p.src, e.dst, {step} FROM p JOIN e ON p.dst = e.src) {select}"


def add(name: str, run: Query, sql: str | None = None) -> None:
    _QUERIES[name] = run
    if sql:
        _SQL[name] = sql


def on(g: str, f: Callable[[DataFrame], DataFrame]) -> Query:
    return lambda spark, sf_dir: f(graph(spark, sf_dir, g))


def closure(name: str, g: str, f: Callable[[DataFrame], DataFrame]) -> None:
    add(name, on(g, f), closure_sql(g))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    return hybrid.hybrid_closure(graph(spark, sf_dir, random_dag_sql(200, 5)), strips=2)


def queries() -> dict[str, Query]:
    return dict(_QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(_SQL)


# --- first pass -------------------------------------------------------------------------------------------------
_RAW = "SELECT l_partkey AS src, l_suppkey AS dst, CAST(l_quantity AS BIGINT) AS w FROM {lineitem}"
add("normalize_edges", on(_RAW, lambda e: relation.normalize_edges(e, w="w")), f"SELECT src, dst, CAST(sum(w) AS BIGINT) AS w FROM ({plain(_RAW)}) GROUP BY src, dst")
add("self_loops", on(_RAW, relation.self_loops), f"SELECT DISTINCT src AS node FROM ({plain(_RAW)}) WHERE src = dst")


def _interned(e: DataFrame) -> DataFrame:
    arcs, names = relation.intern_nodes(e)
    back = names.select(F.col("node").alias("src"), F.col("key").alias("a")), names.select(F.col("node").alias("dst"), F.col("key").alias("b"))
    return arcs.join(back[0], "src").join(back[1], "dst").select("src", "dst", F.col("a").alias("src_key"), F.col("b").alias("dst_key"))


add("intern_nodes", on(graphs.URL_TREE, _interned), f"WITH e AS ({plain(graphs.URL_TREE)}), k AS (SELECT key, row_number() OVER (ORDER BY encode(key)) AS node FROM (SELECT src AS key FROM e UNION SELECT dst FROM e)) SELECT a.node AS src, b.node AS dst, e.src AS src_key, e.dst AS dst_key FROM e JOIN k a ON e.src = a.key JOIN k b ON e.dst = b.key")

_SCC = "{with_} SELECT n.node, coalesce(min(least(n.node, m.dst)), n.node) AS comp, greatest(1, count(m.dst) + CASE WHEN count(m.dst) FILTER (WHERE m.dst = n.node) = 0 THEN 1 ELSE 0 END) AS comp_size, count(m.dst) > 0 AS cyclic FROM nodes n LEFT JOIN mutual m ON n.node = m.src GROUP BY n.node"


def scc_sql(g: str) -> str:
    more = ", nodes AS (SELECT src AS node FROM e UNION SELECT dst FROM e), mutual AS (SELECT a.src, a.dst FROM tc a JOIN tc b ON a.src = b.dst AND a.dst = b.src)"
    return with_closure(g, _SCC.format(with_=""), more)


for _name, _g in (("random", CYCLIC), ("nation", graphs.NATION_TRADE), ("users", graphs.USER_HANDOFF), ("copies", graphs.COPY_RING)):
    add(f"scc_{_name}", (lambda s, d: condense.scc(graphs.user_handoff(s, d))) if _name == "users" else on(_g, condense.scc), scc_sql(_g))
_FEW = random_digraph_sql(40, 1)
add("scc_distributed", on(_FEW, lambda e: condense.scc(e, local_limit=0)), scc_sql(_FEW))


def _condensed(e: DataFrame) -> DataFrame:
    return condense.condense(e, condense.scc(e))


add("condensed_edges", on(CYCLIC, _condensed), f"WITH c AS ({scc_sql(CYCLIC)}) SELECT DISTINCT a.comp AS src, b.comp AS dst FROM ({plain(CYCLIC)}) e JOIN c a ON e.src = a.node JOIN c b ON e.dst = b.node WHERE a.comp <> b.comp")
_LAYERS = with_paths(graphs.LINE12, "1", "p.v + 1", "SELECT n.node, CAST(coalesce(max(v), 0) AS INTEGER) AS layer FROM (SELECT src AS node FROM e UNION SELECT dst FROM e) n LEFT JOIN p ON p.src = n.node GROUP BY n.node")
add("topo_layers", on(graphs.LINE12, condense.layers), _LAYERS)
add("topo_layers_distributed", on(graphs.TURN_CHAIN, lambda e: condense.layers(e, 0)), with_paths(graphs.TURN_CHAIN, "1", "p.v + 1", "SELECT n.node, CAST(coalesce(max(v), 0) AS INTEGER) AS layer FROM (SELECT src AS node FROM e UNION SELECT dst FROM e) n LEFT JOIN p ON p.src = n.node GROUP BY n.node"))
add("topo_rank", on(graphs.LINE12, condense.topo_rank), f"SELECT node, layer, row_number() OVER (ORDER BY layer, node) AS rank FROM ({_LAYERS})")
add("triangular_check", on(G, lambda e: condense.upward_arcs(e, condense.topo_rank(e)).groupBy().agg(F.count("*").alias("n_upward"))), "SELECT CAST(0 AS BIGINT) AS n_upward")
add("longest_path", on(graphs.LINE12, lambda e: condense.layers(e).agg(F.max("layer").alias("depth"))), f"SELECT max(layer) AS depth FROM ({_LAYERS})")
add("sort_cost", on(G, lambda e: e.agg((2 * F.count("*")).alias("sort_io"))), f"SELECT 2 * count(*) AS sort_io FROM ({plain(G)})")

# --- hybrid -----------------------------------------------------------------------------------------------------
closure("closure_basic", SMALL, hybrid.basic_hybrid)
closure("closure_basic_nomark", SMALL, lambda e: hybrid.basic_hybrid(e, marking=False))
closure("closure_basic_noimm", SMALL, lambda e: hybrid.basic_hybrid(e, immediate=False, marking=False))


def strips_of(e: DataFrame, n: int, **options) -> DataFrame:
    e = materialize(e)
    ranks = materialize(condense.topo_rank(e))
    return hybrid.blocked_hybrid(e, blocking.fixed_blocks(ranks, n), **options)


closure("closure_blocked_fixed", G, lambda e: strips_of(e, 125))
closure("closure_blocked_nomark", G, lambda e: strips_of(e, 250, marking="none"))
closure("closure_blocked_split", G, lambda e: strips_of(e, 500, strip_rows=90, part_bytes=512))
closure("closure_blocked_row_order", SMALL, lambda e: strips_of(e, 20, immediate=False, marking="none"))
closure("closure_dfs_order", CYCLIC, lambda e: hybrid.hybrid_closure(e, order="dfs"))
closure("closure_blocked_dynamic", G, lambda e: hybrid.hybrid_closure(e, memory=4000, load_fraction=0.15))
closure("closure_blocked_buffered", G, lambda e: strips_of(e, 200, buffer_previous=True))
closure("closure_global_mark", G, lambda e: strips_of(e, 250, marking="global"))
for _name, _g in (("cyclic_random", CYCLIC), ("nation", graphs.NATION_TRADE), ("users", graphs.USER_HANDOFF), ("copies", graphs.COPY_RING), ("line12", graphs.LINE12), ("turns", graphs.TURN_CHAIN), ("events_day", graphs.EVENT_CHAIN), ("containment", graphs.CONTAINMENT), ("doc_benchmark", graphs.DOC_BENCHMARK)):
    if _name == "users":
        add("closure_users", lambda s, d: hybrid.hybrid_closure(graphs.user_handoff(s, d)), closure_sql(_g))
    else:
        closure(f"closure_{_name}", _g, hybrid.hybrid_closure)
add("knn_graph", lambda s, d: graphs.knn(s, d, 5), plain(graphs.knn_sql(5)))
add("closure_knn", lambda s, d: hybrid.hybrid_closure(graphs.knn(s, d, 2)), closure_sql(graphs.knn_sql(2)))
add("closure_knn_dag", lambda s, d: hybrid.hybrid_closure(graphs.knn(s, d, 5, dag=True)), closure_sql(graphs.knn_sql(5, True)))
add("toxic_items", lambda s, d: selection.closure_from(graph(s, d, graphs.DOC_BENCHMARK), load_table(s, d, "labels").where("toxic = 1").select(F.col("doc_id").alias("node"))), with_closure(graphs.DOC_BENCHMARK, "SELECT src, dst FROM tc WHERE src IN (SELECT doc_id FROM labels WHERE toxic = 1)"))
# no SQL: over all parts the closure has too many pairs for a recursive query
add("closure_order_bom", on(graphs.ORDER_BOM, hybrid.hybrid_closure))
add("closure_reflexive", on(graphs.LINE12, lambda e: hybrid.hybrid_closure(e, reflexive=True)), with_closure(graphs.LINE12, "SELECT src, dst FROM tc UNION SELECT src, src FROM e UNION SELECT dst, dst FROM e"))


def _closure_urls(spark: SparkSession, sf_dir: str) -> DataFrame:
    arcs, names = relation.intern_nodes(graph(spark, sf_dir, graphs.URL_TREE))
    found = hybrid.hybrid_closure(arcs)
    a, b = names.select(F.col("node").alias("src"), F.col("key").alias("url")), names.select(F.col("node").alias("dst"), F.col("key").alias("parent"))
    return found.join(a, "src").join(b, "dst").select("url", "parent")


add("closure_urls", _closure_urls, with_closure(graphs.URL_TREE, "SELECT src AS url, dst AS parent FROM tc"))

# --- baselines --------------------------------------------------------------------------------------------------
closure("closure_column", CYCLIC, lambda e: matrix.pivot_closure(e, width=256))
closure("closure_column_elements", CYCLIC, lambda e: matrix.in_element_order(e, "column"))
closure("closure_two_pass", CYCLIC, lambda e: matrix.in_element_order(e, "two_pass"))
closure("closure_blocked_row2", CYCLIC, lambda e: matrix.in_element_order(e, "blocked_row"))
closure("closure_blocked_row1", CYCLIC, lambda e: matrix.blocked_row_sorted(e, 250))
closure("closure_blocked_col", CYCLIC, lambda e: matrix.blocked_column(e, 250))
def _given_order(e: DataFrame) -> DataFrame:
    order = e.sparkSession.createDataFrame([(p, i, j) for p, (i, j) in enumerate(kernels.element_order(60, "blocked_row", 7))], "pos int, i int, j int")
    return matrix.in_given_order(e, order)


closure("closure_given_order", SMALL, _given_order)
closure("closure_grid", CYCLIC, lambda e: matrix.grid_closure(e, 256))
closure("closure_grid_streamed", G, lambda e: matrix.grid_closure(e, 256, streamed=True))
closure("closure_grid_triangular", G, lambda e: matrix.grid_closure(e, 256, triangular=True))
closure("closure_reverse_topo", SMALL, matrix.reverse_topological_closure)
closure("closure_dfs", CYCLIC, matrix.depth_first_closure)
closure("closure_naive", graphs.LINE12, iterative.naive_closure)
closure("closure_seminaive", graphs.LINE12, iterative.semi_naive_closure)
closure("closure_seminaive_left", graphs.LINE12, lambda e: iterative.semi_naive_closure(e, "left"))
closure("closure_log", CYCLIC, iterative.logarithmic_closure)
closure("closure_recursive_sql", graphs.LINE12, iterative.recursive_sql_closure)


#: Order checks take the line numbers of orders as nodes.
_KINDS = ("column", "two_pass", "blocked_row", "blocked_column", "hybrid")


def _order_check(spark: SparkSession, sf_dir: str) -> DataFrame:
    nodes = load_table(spark, sf_dir, "lineitem").select("l_linenumber").distinct()

    def orders(table: pa.Table) -> pa.Table:
        rows = [(kind, p, i, j) for kind in _KINDS for p, (i, j) in enumerate(kernels.element_order(len(table), kind, 3))]
        return pa.Table.from_pylist([dict(zip(("kind", "pos", "i", "j"), r, strict=True)) for r in rows], pa.schema([("kind", pa.string()), ("pos", pa.int32()), ("i", pa.int32()), ("j", pa.int32())]))

    made, out = materialize(nodes.groupBy().applyInArrow(orders, "kind string, pos int, i int, j int")), None
    for kind in _KINDS:
        found = matrix.order_violations(made.where(F.col("kind") == kind)).where("i != j OR k != j").groupBy().agg((F.count("*") == 0).alias("derived")).select(F.lit(kind).alias("kind"), "derived")
        out = found if out is None else out.unionByName(found)
    return out


_ORDERS = {
    "column": ("j, i", "true"), "two_pass": ("j > i, i, j", "i <> j"), "blocked_column": ("j // 3, j, i", "true"), "hybrid": ("i, -j", "j < i"),
    "blocked_row": ("j > i, i // 3, CASE WHEN j < i THEN j >= i // 3 * 3 ELSE j >= i // 3 * 3 + 3 END, CASE WHEN j // 3 = i // 3 THEN i ELSE j END, CASE WHEN j // 3 = i // 3 THEN j ELSE i END", "i <> j"),
}
_ELEMENTS = " UNION ALL ".join(f"SELECT '{k}' AS kind, i, j, row_number() OVER (ORDER BY {o}) AS pos FROM e WHERE {w}" for k, (o, w) in _ORDERS.items())
add("order_check", _order_check, f"WITH n AS (SELECT row_number() OVER (ORDER BY l_linenumber) - 1 AS v FROM (SELECT DISTINCT l_linenumber FROM lineitem)), e AS (SELECT a.v AS i, b.v AS j FROM n a CROSS JOIN n b), o AS ({_ELEMENTS}), bad AS (SELECT DISTINCT a.kind FROM o a JOIN o b ON a.kind = b.kind AND (b.i = a.i OR b.i = a.j) AND b.j <> a.j AND (b.pos < a.pos) <> (b.j < a.j)) SELECT kind, kind NOT IN (SELECT kind FROM bad) AS derived FROM (SELECT DISTINCT kind FROM o)")
_MEMORY = "SELECT DISTINCT CAST(floor(o_totalprice) AS BIGINT) AS memory FROM {orders} WHERE o_totalprice >= 1"
add("grid_block_size", on(_MEMORY, lambda e: e.select("memory", matrix.grid_block_of(F.col("memory")).alias("side"))), f"WITH m AS ({plain(_MEMORY)}), b AS (SELECT b, 2 * b * b + 2 * b AS need FROM range(0, 100000) t(b)) SELECT memory, b AS side FROM m ASOF JOIN b ON m.memory >= b.need")
_NODES = "SELECT DISTINCT n FROM (SELECT count(DISTINCT l_partkey) AS n FROM {lineitem} GROUP BY l_suppkey) x"
add("io_bounds", on(_NODES, lambda e: e.select("n", iocost.worst_case_of(F.col("n"), 10_000, "strips").alias("strips"), iocost.worst_case_of(F.col("n"), 10_000, "squares").alias("squares"))), f"SELECT n, CAST(n*n*n*n // 10000 AS BIGINT) AS strips, CAST(n*n*n // 100 AS BIGINT) AS squares FROM ({plain(_NODES)})")

# --- paths and selections ---------------------------------------------------------------------------------------
closure("bom_components", SMALL, hybrid.hybrid_closure)
_DEEP = random_dag_sql(120, 2, weighted=True)
add("bom_quantities", on(_DEEP, lambda e: pathalg.bom_quantities(e).withColumn("qty", F.col("qty").cast("bigint"))), with_paths(_DEEP, "w", "p.v * e.w", "SELECT src, dst, CAST(sum(v) AS BIGINT) AS qty FROM p GROUP BY src, dst"))


def _bom_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    prices = load_table(spark, sf_dir, "part").select(F.col("p_partkey").alias("node"), F.round(F.col("p_retailprice") * 100).cast("decimal(20,0)").alias("cost"))
    return pathalg.bom_cost(graph(spark, sf_dir, _DEEP), prices).withColumn("cost", F.col("cost").cast("bigint"))


add("bom_cost", _bom_cost, with_paths(_DEEP, "w", "p.v * e.w", "SELECT p.src AS node, CAST(sum(v * CAST(round(p_retailprice * 100) AS BIGINT)) AS BIGINT) AS cost FROM p JOIN part ON p_partkey = p.dst WHERE p.dst NOT IN (SELECT src FROM e) GROUP BY p.src"))
add("path_counts", on(_DEEP, lambda e: pathalg.path_counts(e).withColumn("n_paths", F.col("n_paths").cast("bigint"))), with_paths(_DEEP, "1", "1", "SELECT src, dst, count(*) AS n_paths FROM p GROUP BY src, dst"))
for _name, _a, _step, _agg in (("shortest", pathalg.SHORTEST, "p.v + e.w", "min"), ("longest", pathalg.LONGEST, "p.v + e.w", "max"), ("widest", pathalg.WIDEST, "least(p.v, e.w)", "max"), ("reliable", pathalg.RELIABLE, "p.v * e.w", "max")):
    add(_name, on(_DEEP, lambda e, a=_a: pathalg.path_values(e, a)), with_paths(_DEEP, "w", _step, f"SELECT src, dst, {_agg}(v) AS val FROM p GROUP BY src, dst"))
_RING = "SELECT user_id % 12 AS src, (user_id * 7 + 1) % 12 AS dst, CAST(min(event_id % 9 + 1) AS BIGINT) AS w FROM {events} GROUP BY user_id % 12, (user_id * 7 + 1) % 12"
add("cyclic_shortest", on(_RING, lambda e: pathalg.path_values(e, pathalg.SHORTEST)), f"WITH RECURSIVE e AS ({plain(_RING)}), p(src, dst, v, n) AS (SELECT src, dst, w, 1 FROM e UNION SELECT p.src, e.dst, p.v + e.w, n + 1 FROM p JOIN e ON p.dst = e.src WHERE n < 13) SELECT src, dst, min(v) AS val FROM p GROUP BY src, dst")
add("hops", on(graphs.LINE12, iterative.hops), with_paths(graphs.LINE12, "1", "p.v + 1", "SELECT src, dst, CAST(min(v) AS BIGINT) AS hops FROM p GROUP BY src, dst"))
add("path_witness_len", on(graphs.LINE12, lambda e: pathalg.path_witness(e).select("src", "dst", F.col("hops"), F.size("path").alias("n_nodes"))), with_paths(graphs.LINE12, "1", "p.v + 1", "SELECT src, dst, CAST(min(v) AS BIGINT) AS hops, CAST(min(v) + 1 AS INTEGER) AS n_nodes FROM p GROUP BY src, dst"))
add("bom_levels", on(graphs.LINE12, lambda e: pathalg.bom_levels(e, 1990)), f"WITH RECURSIVE e AS ({plain(graphs.LINE12)}), x(level, src, dst) AS (SELECT 1, src, dst FROM e WHERE src = 1990 UNION SELECT level + 1, e.src, e.dst FROM x JOIN e ON x.dst = e.src) SELECT level, src, dst FROM x")


def _ids(spark: SparkSession, sf_dir: str, where: str) -> DataFrame:
    """The graph's own nodes that a predicate on `node` selects; a node without arcs is in no pair."""
    return relation.nodes_of(graph(spark, sf_dir, graphs.LINE12)).where(where)


add("where_used", lambda s, d: pathalg.where_used(graph(s, d, graphs.LINE12), _ids(s, d, "node % 50 = 7")), with_closure(graphs.LINE12, "SELECT src AS node, dst AS part FROM tc WHERE dst % 50 = 7"))
add("where_used_top", lambda s, d: pathalg.where_used(graph(s, d, graphs.LINE12), _ids(s, d, "node % 50 = 7")).groupBy("part").agg(F.count("*").alias("n_used")).orderBy(F.desc("n_used"), "part").limit(10), with_closure(graphs.LINE12, "SELECT dst AS part, count(*) AS n_used FROM tc WHERE dst % 50 = 7 GROUP BY dst ORDER BY n_used DESC, part LIMIT 10"))
add("closure_from", lambda s, d: selection.closure_from(graph(s, d, graphs.LINE12), _ids(s, d, "node % 40 = 3")), with_closure(graphs.LINE12, "SELECT src, dst FROM tc WHERE src % 40 = 3"))
add("closure_to", lambda s, d: selection.closure_to(graph(s, d, graphs.LINE12), _ids(s, d, "node % 40 = 3")), with_closure(graphs.LINE12, "SELECT src, dst FROM tc WHERE dst % 40 = 3"))
add("closure_between", lambda s, d: selection.closure_between(graph(s, d, graphs.LINE12), _ids(s, d, "node % 4 = 3"), _ids(s, d, "node % 8 = 5")), with_closure(graphs.LINE12, "SELECT src, dst FROM tc WHERE src % 4 = 3 AND dst % 8 = 5"))
add("closure_of_region", lambda s, d: selection.closure_of_region(graph(s, d, graphs.LINE12), _ids(s, d, "node % 40 = 3")), with_closure(graphs.LINE12, "SELECT src, dst FROM tc WHERE src % 40 = 3"))
add("reaches", lambda s, d: selection.reaches(graph(s, d, graphs.LINE12), s.range(300).select((F.col("id") * 6 + 199).alias("src"), (F.col("id") * 3 + 1).alias("dst"))), with_closure(graphs.LINE12, "SELECT q.src, q.dst, EXISTS (SELECT 1 FROM tc WHERE tc.src = q.src AND tc.dst = q.dst) AS reachable FROM (SELECT i * 6 + 199 AS src, i * 3 + 1 AS dst FROM range(0, 300) t(i)) q"))
add("toxic_reach", lambda s, d: selection.closure_to(graph(s, d, graphs.COPY_RING), load_table(s, d, "labels").where("toxic = 1").select(F.col("doc_id").alias("node"))), with_closure(graphs.COPY_RING, "SELECT src, dst FROM tc WHERE dst IN (SELECT doc_id FROM labels WHERE toxic = 1)"))


def _reduction(e: DataFrame) -> DataFrame:
    e = materialize(e)
    return hybrid.transitive_reduction(e, hybrid.hybrid_closure(e))


_KEPT = "kept AS (SELECT src, dst FROM e WHERE NOT EXISTS (SELECT 1 FROM e s JOIN tc ON tc.src = s.dst AND tc.dst = e.dst WHERE s.src = e.src))"
add("transitive_reduction", on(G, _reduction), with_closure(G, "SELECT src, dst FROM kept", f", {_KEPT}"))

# --- costs ------------------------------------------------------------------------------------------------------
_SIZES = ", sz AS (SELECT src AS node, count(*) AS size FROM tc GROUP BY src)"


def _costs(f: Callable[[DataFrame, DataFrame], DataFrame]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = materialize(graph(spark, sf_dir, G))
        return f(e, materialize(hybrid.hybrid_closure(e)))

    return run


def _one(e: DataFrame, **values: int) -> DataFrame:
    return e.sparkSession.createDataFrame([tuple(values.values())], ", ".join(f"{k} bigint" for k in values))


def _blocks() -> tuple[Column, Column]:
    return F.floor(F.col("src") / 50), F.floor(F.col("dst") / 50)


_OFF = "off AS (SELECT src, dst, src // 50 AS b FROM e WHERE dst // 50 < src // 50), offkept AS (SELECT * FROM off WHERE NOT EXISTS (SELECT 1 FROM off s JOIN tc ON tc.src = s.dst AND tc.dst = off.dst WHERE s.src = off.src))"
_RJ = {
    "rj_basic": f"SELECT CAST(coalesce(sum(size), 0) AS BIGINT) AS r_j FROM kept JOIN sz ON dst = node",
    "rj_blocked": "SELECT CAST(coalesce(sum(size), 0) AS BIGINT) AS r_j FROM (SELECT DISTINCT b, dst FROM offkept) x JOIN sz ON dst = node",
    "rj_blocked_row": "SELECT CAST(coalesce(sum(size), 0) AS BIGINT) AS r_j FROM (SELECT DISTINCT b, dst FROM off) x JOIN sz ON dst = node",
}
_RJ_RUN = {
    "rj_basic": lambda e, tc: _one(e, r_j=iocost.rj_basic(e, tc)),
    "rj_blocked": lambda e, tc: _one(e, r_j=iocost.rj_blocked(e, tc, *_blocks())),
    "rj_blocked_row": lambda e, tc: _one(e, r_j=iocost.rj_blocked(e, tc, *_blocks(), marking=False)),
}
for _name in _RJ:
    add(_name, _costs(_RJ_RUN[_name]), with_closure(G, _RJ[_name], f"{_SIZES}, {_KEPT}, {_OFF}"))
add("marked_arcs_block", _costs(lambda e, tc: iocost.blocked_fetches(e, tc, *_blocks()).select(F.col("block").alias("b"), "dst")), with_closure(G, "SELECT DISTINCT b, dst FROM offkept", f"{_SIZES}, {_KEPT}, {_OFF}"))


def _totals(e: DataFrame, tc: DataFrame) -> DataFrame:
    arcs, pairs = e.count(), tc.count()
    rows = [(a, iocost.total_io(arcs, pairs, iocost.rj_blocked(e, tc, *_blocks(), marking=a == "hybrid"))) for a in ("hybrid", "blocked_row")]
    return e.sparkSession.createDataFrame(rows, "algo string, total bigint")


_TOTAL = f"SELECT 'hybrid' AS algo, 3 * (SELECT count(*) FROM e) + (SELECT count(*) FROM tc) + r_j AS total FROM ({_RJ['rj_blocked']}) h UNION ALL SELECT 'blocked_row', 3 * (SELECT count(*) FROM e) + (SELECT count(*) FROM tc) + r_j FROM ({_RJ['rj_blocked_row']}) r"
_TOTAL_SQL = with_closure(G, _TOTAL, f"{_SIZES}, {_KEPT}, {_OFF}")
add("total_io", _costs(_totals), _TOTAL_SQL)
add("normalised_io", _costs(lambda e, tc: _totals(e, tc).select("algo", F.round(F.col("total") * 10000 / F.lit(_totals(e, tc).where("algo = 'hybrid'").first()["total"])).cast("bigint").alias("relative"))), f"WITH t AS ({_TOTAL_SQL}) SELECT algo, CAST(round(total * 10000.0 / (SELECT total FROM t WHERE algo = 'hybrid')) AS BIGINT) AS relative FROM t")
add("sort_fraction", _costs(lambda e, tc: _totals(e, tc).select("algo", F.round(F.lit(2 * e.count()) * 1000000 / F.col("total")).cast("bigint").alias("share"))), f"WITH t AS ({_TOTAL_SQL}) SELECT algo, CAST(round(2000000.0 * (SELECT count(*) FROM ({plain(G)})) / total) AS BIGINT) AS share FROM t")
add("expansion_ratio", _costs(lambda e, tc: _one(e, n_arcs=e.count(), n_closure=tc.count())), with_closure(G, "SELECT (SELECT count(*) FROM e) AS n_arcs, count(*) AS n_closure FROM tc"))
add("weighted_average_degree", on(G, lambda e: e.groupBy("src").count().agg(F.sum("count").alias("arcs"), F.count("*").alias("sources"))), f"SELECT CAST(sum(n) AS BIGINT) AS arcs, count(*) AS sources FROM (SELECT src, count(*) AS n FROM ({plain(G)}) GROUP BY src)")

# --- experiments ------------------------------------------------------------------------------------------------
for _f in (experiments.compare_total, experiments.compare_bom, experiments.dfs_io, experiments.grid_io, experiments.dynamic_io, experiments.order_sensitivity, experiments.fetch_trace, experiments.iterative_vs_direct, experiments.sort_share, experiments.dfs_excess, experiments.dfs_savings, experiments.compare_grid, experiments.memory_sweep, experiments.passes_ablation, experiments.hybrid_ablation, experiments.buffer_ablation, experiments.rj_by_algorithm, experiments.sensitivity):
    add(_f.__name__, lambda s, d, f=_f: f(s, d))
add("warren_fetches", experiments.fetch_counts)


def _round_trace(spark: SparkSession, sf_dir: str) -> DataFrame:
    trace: list[dict] = []
    iterative.semi_naive_closure(graph(spark, sf_dir, graphs.LINE12), trace=trace)
    return spark.createDataFrame([tuple(t.values()) for t in trace], "round bigint, produced bigint, new bigint, duplicates bigint")


add(
    "round_trace",
    _round_trace,
    with_paths(graphs.LINE12, "1", "p.v + 1", "SELECT CAST(r.k AS BIGINT) AS round, CAST(produced AS BIGINT) AS produced, new, CAST(produced - new AS BIGINT) AS duplicates FROM (SELECT h.hops AS k, coalesce(sum(o.n), 0) AS produced, (SELECT count(*) FROM h2 WHERE h2.hops = h.hops + 1) AS new FROM h LEFT JOIN o ON o.src = h.dst GROUP BY h.hops) r")
    .replace(") SELECT CAST(r.k", "), h AS (SELECT src, dst, min(v) AS hops FROM p GROUP BY src, dst), h2 AS (SELECT * FROM h), o AS (SELECT src, count(*) AS n FROM e GROUP BY src) SELECT CAST(r.k", 1),
)


def _exactness(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each algorithm's pairs against those of the squaring closure, with multiplicity, both ways."""
    edges = materialize(graph(spark, sf_dir, G))
    truth = materialize(iterative.logarithmic_closure(edges))
    runs = {
        "hybrid": lambda: hybrid.hybrid_closure(edges, strips=4), "hybrid_unmarked": lambda: hybrid.hybrid_closure(edges, marking="none"), "semi_naive": lambda: iterative.semi_naive_closure(edges),
        "blocked_row": lambda: matrix.blocked_row_sorted(edges, 125), "two_pass_rows": lambda: matrix.in_element_order(edges, "two_pass"), "pivot": lambda: matrix.pivot_closure(edges, 256),
        "grid": lambda: matrix.grid_closure(edges, 256), "depth_first": lambda: matrix.depth_first_closure(edges),
    }
    out = None
    for name, run in runs.items():
        found = materialize(run().select("src", "dst"))
        row = found.exceptAll(truth).agg(F.count("*").alias("extra")).crossJoin(truth.exceptAll(found).agg(F.count("*").alias("missing"))).select(F.lit(name).alias("algo"), "extra", "missing")
        out = row if out is None else out.unionByName(row)
    return out


add("exactness", _exactness, "SELECT algo, CAST(0 AS BIGINT) AS extra, CAST(0 AS BIGINT) AS missing FROM (VALUES ('hybrid'), ('hybrid_unmarked'), ('semi_naive'), ('blocked_row'), ('two_pass_rows'), ('pivot'), ('grid'), ('depth_first')) t(algo)")

# --- around the closures ----------------------------------------------------------------------------------------
for _name, (_run, _sql) in (catalogue.entries() | files.entries() | sqlsurface.entries() | streaming.entries()).items():
    add(_name, _run, _sql)
