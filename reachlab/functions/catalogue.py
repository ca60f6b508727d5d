"""DataFrame operators and scalar functions that surround the closures, each with the SQL it agrees with."""

from __future__ import annotations

from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql import types as T

from reachlab.sources.graphs import CONTAINMENT, LINE12, graph, load_table, plain, random_dag_sql

Entry = tuple[Callable[[SparkSession, str], DataFrame], str | None]
G = random_dag_sql(500, 2)
_G, _L = plain(G), plain(LINE12)


def project_edges(df: DataFrame, src: str, dst: str, w: str | None = None) -> DataFrame:
    return df.select(F.col(src).cast("bigint").alias("src"), F.col(dst).cast("bigint").alias("dst"), *([F.col(w).cast("bigint").alias("w")] if w else []))


def drop_self_loops(edges: DataFrame) -> DataFrame:
    return edges.where("src <> dst")


def between_ranks(edges: DataFrame, low: int, high: int) -> DataFrame:
    return edges.where(F.col("src").between(low, high))


def in_block(edges: DataFrame, low: int, high: int) -> DataFrame:
    return edges.where(F.col("src").between(low, high) & (F.col("dst") >= low))


def off_block(edges: DataFrame, low: int, high: int) -> DataFrame:
    return edges.where(F.col("src").between(low, high) & (F.col("dst") < low))


def sources_in(edges: DataFrame, nodes: DataFrame | list[int]) -> DataFrame:
    if isinstance(nodes, list):
        return edges.where(F.col("src").isin(nodes))
    return edges.join(nodes.select(F.col("node").alias("src")), "src", "left_semi").select(*edges.columns)


def arc_kind(edges: DataFrame, low: int) -> DataFrame:
    return edges.withColumn("kind", F.when(F.col("src") < low, "below").when(F.col("dst") >= low, "diagonal").otherwise("off"))


def as_of(left: DataFrame, right: DataFrame, key: str, time: str, value: str) -> DataFrame:
    """Each left row with the last earlier or equal value of its key: both sides in one window, no pair is formed.
    Rows of one instant: right before left."""
    both = left.select(key, time, "id", F.lit(None).cast(right.schema[value].dataType).alias(value), F.lit(1).alias("side")).unionByName(right.select(key, time, F.lit(None).cast("bigint").alias("id"), value, F.lit(0).alias("side")))
    frame = W.partitionBy(key).orderBy(time, "side", "id").rowsBetween(W.unboundedPreceding, 0)
    return both.withColumn(value, F.last(value, ignorenulls=True).over(frame)).where("side = 1").select("id", value)


def _g(f: Callable[[DataFrame], DataFrame], sql: str, g: str = G) -> Entry:
    return lambda s, d: f(graph(s, d, g)), sql


def _t(name: str, f: Callable[[DataFrame], DataFrame], sql: str) -> Entry:
    return lambda s, d: f(load_table(s, d, name)), sql


def _sets(e: DataFrame) -> DataFrame:
    return e.groupBy("src").agg(F.array_sort(F.collect_set("dst")).alias("succ"))


_SETS = f"s AS (SELECT src, list_sort(list(DISTINCT dst)) AS succ FROM ({_L}) GROUP BY src)"
_CLICK = "event_type = 'click'"
_BUY = "event_type = 'purchase'"
_NODES = "(SELECT DISTINCT src AS node FROM e UNION SELECT DISTINCT dst FROM e)"


def entries() -> dict[str, Entry]:
    out: dict[str, Entry] = {}
    out["proj_edges"] = _t("lineitem", lambda t: project_edges(t, "l_partkey", "l_suppkey", "l_quantity"), "SELECT l_partkey AS src, l_suppkey AS dst, CAST(l_quantity AS BIGINT) AS w FROM lineitem")
    out["flt_self_loops"] = _t("lineitem", lambda t: drop_self_loops(project_edges(t, "l_partkey", "l_suppkey")), "SELECT l_partkey AS src, l_suppkey AS dst FROM lineitem WHERE l_partkey <> l_suppkey")
    out["flt_rank_between"] = _g(lambda e: between_ranks(e, 100, 199), f"SELECT src, dst FROM ({_G}) WHERE src BETWEEN 100 AND 199")
    out["flt_in_block"] = _g(lambda e: in_block(e, 100, 199), f"SELECT src, dst FROM ({_G}) WHERE src BETWEEN 100 AND 199 AND dst >= 100")
    out["flt_off_block"] = _g(lambda e: off_block(e, 100, 199), f"SELECT src, dst FROM ({_G}) WHERE src BETWEEN 100 AND 199 AND dst < 100")
    out["flt_upper"] = _g(lambda e: e.where("src <= dst"), f"SELECT src, dst FROM ({_G}) WHERE src <= dst")
    out["flt_in_list"] = _g(lambda e: sources_in(e, [5, 50, 123, 400]), f"SELECT src, dst FROM ({_G}) WHERE src IN (5, 50, 123, 400)")
    out["flt_in_subquery"] = (lambda s, d: sources_in(graph(s, d, G), load_table(s, d, "part").where("p_size < 10").select(F.col("p_partkey").alias("node"))), f"SELECT src, dst FROM ({_G}) WHERE src IN (SELECT p_partkey FROM part WHERE p_size < 10)")
    out["flt_exists"] = (lambda s, d: load_table(s, d, "part").select(F.col("p_partkey").alias("node")).join(graph(s, d, LINE12).select(F.col("src").alias("node")), "node", "left_semi"), f"SELECT p_partkey AS node FROM part WHERE EXISTS (SELECT 1 FROM ({_L}) e WHERE e.src = p_partkey)")
    out["flt_not_exists"] = (lambda s, d: load_table(s, d, "part").select(F.col("p_partkey").alias("node")).join(graph(s, d, LINE12).select(F.col("src").alias("node")), "node", "left_anti"), f"SELECT p_partkey AS node FROM part WHERE NOT EXISTS (SELECT 1 FROM ({_L}) e WHERE e.src = p_partkey)")
    lagged = lambda: F.lag("event_id").over(W.partitionBy("user_id").orderBy("ts", "event_id"))
    out["flt_null_safe"] = _t("events", lambda t: t.select(F.col("event_id").alias("src"), lagged().alias("dst")).where(F.col("dst").isNotNull() & ~F.col("dst").eqNullSafe(F.col("src"))), "SELECT * FROM (SELECT event_id AS src, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND dst IS DISTINCT FROM src")
    out["flt_like"] = _t("pages", lambda t: t.where(F.col("url").like("%.example.net/%")).select("page_id", "url"), "SELECT page_id, url FROM pages WHERE url LIKE '%.example.net/%'")
    out["flt_regex"] = _t("pages", lambda t: t.where(F.col("url").rlike("/(en|fr)/[0-9]{2}(/|$)")).select("page_id", "url"), "SELECT page_id, url FROM pages WHERE regexp_matches(url, '/(en|fr)/[0-9]{2}(/|$)')")
    out["proj_case"] = _g(lambda e: arc_kind(e, 250), f"SELECT src, dst, CASE WHEN src < 250 THEN 'below' WHEN dst >= 250 THEN 'diagonal' ELSE 'off' END AS kind FROM ({_G})")

    two = f"WITH e AS ({_G}) SELECT DISTINCT a.src, b.dst FROM e a JOIN e b ON a.dst = b.src"

    def compose(e: DataFrame, hint: str | None = None) -> DataFrame:
        right = e.select(F.col("src").alias("mid"), F.col("dst").alias("to"))
        right = right.hint(hint) if hint else right
        return e.join(right, F.col("dst") == F.col("mid")).select("src", F.col("to").alias("dst")).distinct()

    for name, hint in (("join_broadcast", "broadcast"), ("join_shuffle_hash", "shuffle_hash"), ("join_sort_merge", "merge"), ("join_self", None)):
        out[name] = _g(lambda e, h=hint: compose(e, h), two)
    out["join_theta"] = _t("nation", lambda t: t.select(F.col("n_nationkey").alias("a")).join(t.select(F.col("n_nationkey").alias("b"), F.col("n_regionkey").alias("r")), (F.col("a") < F.col("b")) & (F.col("r") > 1)).select("a", "b"), "SELECT x.n_nationkey AS a, y.n_nationkey AS b FROM nation x JOIN nation y ON x.n_nationkey < y.n_nationkey AND y.n_regionkey > 1")

    def ranges(s: SparkSession, d: str) -> DataFrame:
        blocks = s.range(10).select(F.col("id").alias("block"), (F.col("id") * 50).alias("lo"), (F.col("id") * 50 + 49).alias("hi"))
        return graph(s, d, G).join(F.broadcast(blocks), F.col("src").between(F.col("lo"), F.col("hi"))).select("src", "dst", "block")

    out["join_range"] = (ranges, f"SELECT src, dst, block FROM ({_G}) JOIN (SELECT i AS block, i * 50 AS lo, i * 50 + 49 AS hi FROM range(0, 10) t(i)) ON src BETWEEN lo AND hi")
    seconds = "CAST(floor(epoch(ts)) AS BIGINT)"

    def soon(t: DataFrame) -> DataFrame:
        t = t.withColumn("at", F.unix_timestamp(F.col("ts").cast("timestamp")))
        clicks = t.where(_CLICK).select("user_id", F.col("event_id").alias("click"), F.col("at").alias("c"), F.floor(F.col("at") / 1800).alias("slot"))
        buys = t.where(_BUY).select("user_id", F.col("event_id").alias("buy"), F.col("at").alias("b"), F.explode(F.array(F.floor(F.col("at") / 1800), F.floor(F.col("at") / 1800) - 1)).alias("slot"))
        return clicks.join(buys, ["user_id", "slot"]).where("b BETWEEN c AND c + 1800").select("click", "buy")

    out["join_interval"] = _t("events", soon, f"WITH t AS (SELECT *, {seconds} AS at FROM events) SELECT a.event_id AS click, b.event_id AS buy FROM t a JOIN t b ON a.user_id = b.user_id AND b.at BETWEEN a.at AND a.at + 1800 WHERE a.event_type = 'click' AND b.event_type = 'purchase'")
    out["join_asof"] = _t("events", lambda t: as_of(t.where(_BUY).select("user_id", "ts", F.col("event_id").alias("id")), t.where(_CLICK).select("user_id", "ts", F.col("event_id").alias("click")), "user_id", "ts", "click"), "SELECT b.event_id AS id, (SELECT max_by(c.event_id, (c.ts, c.event_id)) FROM events c WHERE c.event_type = 'click' AND c.user_id = b.user_id AND c.ts <= b.ts) AS click FROM events b WHERE b.event_type = 'purchase'")
    out["join_semi"] = _g(lambda e: e.join(e.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst"), f"WITH e AS ({_G}) SELECT src, dst FROM e WHERE dst IN (SELECT src FROM e)")
    out["join_anti"] = _g(lambda e: e.join(e.select(F.col("src").alias("dst")).distinct(), "dst", "left_anti").select("src", "dst"), f"WITH e AS ({_G}) SELECT src, dst FROM e WHERE dst NOT IN (SELECT src FROM e)")
    out["join_left"] = (lambda s, d: load_table(s, d, "part").select(F.col("p_partkey").alias("node")).join(graph(s, d, LINE12).groupBy(F.col("src").alias("node")).agg(F.count("*").alias("n")), "node", "left"), f"SELECT p_partkey AS node, n FROM part LEFT JOIN (SELECT src, count(*) AS n FROM ({_L}) GROUP BY src) ON src = p_partkey")
    degrees = f"o AS (SELECT src AS node, count(*) AS n_out FROM e GROUP BY src), i AS (SELECT dst AS node, count(*) AS n_in FROM e GROUP BY dst)"
    out["join_full"] = _g(lambda e: e.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("n_out")).join(e.groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("n_in")), "node", "full"), f"WITH e AS ({_G}), {degrees} SELECT coalesce(o.node, i.node) AS node, n_out, n_in FROM o FULL JOIN i ON o.node = i.node")
    out["agg_degree"] = _g(lambda e: e.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("n_out")).join(e.groupBy(F.col("dst").alias("node")).agg(F.count("*").alias("n_in")), "node"), f"WITH e AS ({_G}), {degrees} SELECT o.node, n_out, n_in FROM o JOIN i ON o.node = i.node")
    out["join_cross"] = _t("nation", lambda t: t.select("n_regionkey", F.col("n_nationkey").alias("a")).join(t.select("n_regionkey", F.col("n_nationkey").alias("b")), "n_regionkey").select("a", "b"), "SELECT x.n_nationkey AS a, y.n_nationkey AS b FROM nation x JOIN nation y ON x.n_regionkey = y.n_regionkey")
    out["join_multiway"] = (lambda s, d: load_table(s, d, "lineitem").join(load_table(s, d, "orders"), F.col("l_orderkey") == F.col("o_orderkey")).join(load_table(s, d, "customer"), F.col("o_custkey") == F.col("c_custkey")).join(load_table(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(load_table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).groupBy("r_name", "n_name").agg(F.count("*").alias("n_lines")), "SELECT r_name, n_name, count(*) AS n_lines FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY ALL")

    low, high = "src < 300", "src >= 200"
    for name, spark_f, word in (("set_union", lambda a, b: a.union(b).distinct(), "UNION"), ("set_union_all", lambda a, b: a.unionByName(b), "UNION ALL"), ("set_intersect", lambda a, b: a.intersect(b), "INTERSECT"), ("set_intersect_all", lambda a, b: a.intersectAll(b), "INTERSECT ALL"), ("set_except", lambda a, b: a.subtract(b), "EXCEPT"), ("set_except_all", lambda a, b: a.exceptAll(b), "EXCEPT ALL")):
        out[name] = _g(lambda e, f=spark_f: f(e.where(low), e.where(high)), f"WITH e AS ({_G}) SELECT src, dst FROM e WHERE {low} {word} SELECT src, dst FROM e WHERE {high}")

    out["agg_distinct"] = _t("lineitem", lambda t: t.select("l_partkey", "l_suppkey").distinct(), "SELECT DISTINCT l_partkey, l_suppkey FROM lineitem")
    out["agg_count_distinct"] = _t("lineitem", lambda t: t.groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("n_parts")), "SELECT l_suppkey, count(DISTINCT l_partkey) AS n_parts FROM lineitem GROUP BY l_suppkey")
    out["agg_sort_based"] = _g(lambda e: _sets(e).select("src", F.array_join("succ", ",").alias("succ")), f"WITH {_SETS} SELECT src, array_to_string(succ, ',') AS succ FROM s", LINE12)
    out["agg_bitmap"] = _g(lambda e: e.groupBy("src", F.bitmap_bucket_number("dst").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("dst")).alias("bits")).select("src", F.bitmap_count("bits").alias("n")).groupBy("src").agg(F.sum("n").alias("n_succ")), f"SELECT src, count(DISTINCT dst) AS n_succ FROM ({_L}) GROUP BY src", LINE12)
    out["agg_bitmap_or"] = _g(lambda e: e.groupBy("src", F.bitmap_bucket_number("dst").alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position("dst")).alias("bits")).groupBy("bucket").agg(F.bitmap_or_agg("bits").alias("bits")).agg(F.sum(F.bitmap_count("bits")).alias("n_targets")), f"SELECT count(DISTINCT dst) AS n_targets FROM ({_L})", LINE12)
    out["agg_approx"] = (lambda s, d: load_table(s, d, "lineitem").groupBy("l_returnflag").agg(F.approx_count_distinct("l_partkey", 0.02).alias("about")), None)
    out["agg_hll_sketch"] = (lambda s, d: load_table(s, d, "lineitem").groupBy("l_returnflag").agg(F.hll_sketch_agg("l_partkey").alias("sketch")).agg(F.hll_sketch_estimate(F.hll_union_agg("sketch")).alias("about")), None)
    geo = "customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"

    def located(s: SparkSession, d: str) -> DataFrame:
        return load_table(s, d, "customer").join(load_table(s, d, "nation"), F.col("c_nationkey") == F.col("n_nationkey")).join(load_table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))

    out["agg_rollup"] = (lambda s, d: located(s, d).rollup("r_name", "n_name").agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("gid")), f"SELECT r_name, n_name, count(*) AS n, CAST(grouping(r_name, n_name) AS BIGINT) AS gid FROM {geo} GROUP BY ROLLUP (r_name, n_name)")
    out["agg_cube"] = (lambda s, d: located(s, d).cube("r_name", "c_mktsegment").agg(F.count("*").alias("n"), F.grouping_id().cast("bigint").alias("gid")), f"SELECT r_name, c_mktsegment, count(*) AS n, CAST(grouping(r_name, c_mktsegment) AS BIGINT) AS gid FROM {geo} GROUP BY CUBE (r_name, c_mktsegment)")
    out["agg_grouping_sets"] = (lambda s, d: located(s, d).groupingSets([[F.col("r_name")], [F.col("c_mktsegment")]], F.col("r_name"), F.col("c_mktsegment")).agg(F.count("*").alias("n")), f"SELECT r_name, c_mktsegment, count(*) AS n FROM {geo} GROUP BY GROUPING SETS ((r_name), (c_mktsegment))")
    out["agg_pivot"] = _t("lineitem", lambda t: t.groupBy("l_linenumber").pivot("l_returnflag", ["A", "N", "R"]).agg(F.count(F.lit(1))).na.fill(0), "SELECT l_linenumber, count(*) FILTER (WHERE l_returnflag = 'A') AS \"A\", count(*) FILTER (WHERE l_returnflag = 'N') AS \"N\", count(*) FILTER (WHERE l_returnflag = 'R') AS \"R\" FROM lineitem GROUP BY l_linenumber")
    out["agg_filter"] = _g(lambda e: e.groupBy("src").agg(F.expr("count(*) FILTER (WHERE dst >= 100)").alias("n_high"), F.count("*").alias("n")), f"SELECT src, count(*) FILTER (WHERE dst >= 100) AS n_high, count(*) AS n FROM ({_G}) GROUP BY src")
    out["agg_having"] = _g(lambda e: e.groupBy("src").agg(F.count("*").alias("n")).where("n >= 4"), f"SELECT src, count(*) AS n FROM ({_L}) GROUP BY src HAVING count(*) >= 4", LINE12)
    out["agg_max_by"] = _t("orders", lambda t: t.groupBy("o_custkey").agg(F.max_by("o_orderkey", F.struct("o_orderdate", "o_orderkey")).alias("last")), "SELECT o_custkey, max_by(o_orderkey, (o_orderdate, o_orderkey)) AS last FROM orders GROUP BY o_custkey")
    out["agg_percentile"] = _g(lambda e: e.groupBy("src").agg(F.count("*").alias("n")).agg(F.percentile("n", 0.5).alias("p50"), F.percentile("n", 0.9).alias("p90")), f"SELECT quantile_cont(n, 0.5) AS p50, quantile_cont(n, 0.9) AS p90 FROM (SELECT src, CAST(count(*) AS DOUBLE) AS n FROM ({_L}) GROUP BY src)", LINE12)
    out["agg_percentile_approx"] = (lambda s, d: load_table(s, d, "lineitem").groupBy("l_returnflag").agg(F.percentile_approx("l_quantity", 0.5, 1000).alias("about")), None)

    order = "l_orderkey, l_linenumber, l_suppkey, l_quantity, l_extendedprice"
    line_order = lambda: W.partitionBy("l_partkey").orderBy("l_orderkey", "l_linenumber", "l_suppkey", "l_quantity", "l_extendedprice")
    out["win_first_d"] = _t("lineitem", lambda t: t.withColumn("k", F.row_number().over(line_order())).where("k <= 3").select("l_partkey", "l_orderkey", F.col("k").cast("bigint").alias("k")), f"SELECT l_partkey, l_orderkey, k FROM (SELECT *, row_number() OVER (PARTITION BY l_partkey ORDER BY {order}) AS k FROM lineitem) WHERE k <= 3")
    reach, over = f"r AS (SELECT src % 10 AS g, src, count(*) AS n FROM ({_L}) GROUP BY src)", "OVER (PARTITION BY g ORDER BY n DESC"

    def ranked(f: Callable, tie: bool = False) -> Callable[[DataFrame], DataFrame]:
        def run(e: DataFrame) -> DataFrame:
            w = W.partitionBy("g").orderBy(F.desc("n"), *(["src"] if tie else []))
            return e.groupBy("src").agg(F.count("*").alias("n")).withColumn("g", F.col("src") % 10).select("src", f().over(w).alias("r"))

        return run

    for name, f, sql, tie in (("win_rank", F.rank, "rank()", False), ("win_dense_rank", F.dense_rank, "dense_rank()", False), ("win_ntile", lambda: F.ntile(4), "ntile(4)", True), ("win_percent_rank", F.percent_rank, "percent_rank()", False), ("win_cume_dist", F.cume_dist, "cume_dist()", False)):
        kind = "DOUBLE" if "percent" in name or "cume" in name else "INTEGER"
        out[name] = _g(ranked(f, tie), f"WITH {reach} SELECT src, CAST({sql} {over}{', src' if tie else ''}) AS {kind}) AS r FROM r", LINE12)
    user = lambda: W.partitionBy("user_id").orderBy("ts", "event_id")
    usql = "(PARTITION BY user_id ORDER BY ts, event_id"
    out["win_lag_lead"] = _t("events", lambda t: t.select("event_id", F.lag("event_id").over(user()).alias("before"), F.lead("event_id", 2).over(user()).alias("after2")), f"SELECT event_id, lag(event_id) OVER {usql}) AS before, lead(event_id, 2) OVER {usql}) AS after2 FROM events")
    whole = lambda: user().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    frame = "ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING"
    out["win_first_last"] = _t("events", lambda t: t.select("event_id", F.first_value("event_id").over(whole()).alias("first"), F.last_value("event_id").over(whole()).alias("last")), f"SELECT event_id, first_value(event_id) OVER {usql} {frame}) AS first, last_value(event_id) OVER {usql} {frame}) AS last FROM events")
    out["win_nth"] = _t("events", lambda t: t.select("event_id", F.nth_value("event_id", 3).over(whole()).alias("third")), f"SELECT event_id, nth_value(event_id, 3) OVER {usql} {frame}) AS third FROM events")
    out["win_running_load"] = _g(lambda e: e.groupBy("src").agg(F.count("*").alias("n")).select("src", F.sum("n").over(W.partitionBy(F.col("src") % 7).orderBy("src").rowsBetween(W.unboundedPreceding, 0)).alias("load")), f"SELECT src, CAST(sum(n) OVER (PARTITION BY src % 7 ORDER BY src ROWS UNBOUNDED PRECEDING) AS BIGINT) AS load FROM (SELECT src, count(*) AS n FROM ({_G}) GROUP BY src)")
    hour = lambda: W.partitionBy("user_id").orderBy(F.unix_timestamp(F.col("ts").cast("timestamp"))).rangeBetween(-86400, 0)
    recent = lambda: W.partitionBy("user_id").orderBy(F.unix_timestamp(F.col("ts").cast("timestamp"))).rangeBetween(-3600, 0)
    out["win_moving_hour"] = _t("events", lambda t: t.select("event_id", F.count("*").over(recent()).alias("n")), f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY {seconds} RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW) AS n FROM events")
    out["fn_time"] = _t("events", lambda t: t.select("event_id", F.hour("ts").cast("bigint").alias("h"), F.timestamp_diff("MINUTE", F.date_trunc("day", "ts"), F.col("ts").cast("timestamp")).alias("minutes"), F.unix_timestamp(F.col("ts").cast("timestamp") + F.make_interval(hours=F.lit(36))).alias("later")), "SELECT event_id, hour(ts) AS h, date_diff('second', date_trunc('day', ts), ts) // 60 AS minutes, CAST(floor(epoch(ts + INTERVAL 36 HOURS)) AS BIGINT) AS later FROM events")
    out["fn_log2"] = _t("part", lambda t: t.select("p_partkey", F.round(F.log2(F.col("p_partkey") + 1) * 1000).cast("bigint").alias("bits")), "SELECT p_partkey, CAST(round(log2(p_partkey + 1) * 1000) AS BIGINT) AS bits FROM part")
    out["fn_map_zip"] = _g(lambda e: e.groupBy("src").agg(F.map_from_arrays(F.array_sort(F.collect_list("dst")), F.array_sort(F.collect_list("dst"))).alias("m")).select("src", F.array_join(F.transform(F.map_entries(F.map_zip_with("m", F.map_from_arrays(F.array(F.lit(0).cast("bigint")), F.array(F.lit(-1).cast("bigint"))), lambda k, a, b: F.coalesce(a, F.lit(0)) + F.coalesce(b, F.lit(0)))), lambda x: x["value"].cast("string")), ",").alias("vals")).select("src", F.array_join(F.array_sort(F.split("vals", ",")), ",").alias("vals")), f"SELECT src, array_to_string(list_sort(list(CAST(v AS VARCHAR))), ',') AS vals FROM (SELECT src, CASE WHEN dst = 0 THEN -1 ELSE dst END AS v FROM ({_L}) UNION ALL SELECT DISTINCT src, -1 FROM ({_L}) e WHERE NOT EXISTS (SELECT 1 FROM ({_L}) f WHERE f.src = e.src AND f.dst = 0)) GROUP BY src", LINE12)

    @F.pandas_udf(T.LongType())
    def n_kinds(v: pd.Series) -> int:
        return v.nunique()

    out["agg_udaf"] = _g(lambda e: e.groupBy("src").agg(n_kinds("dst").alias("n")), f"SELECT src, count(DISTINCT dst) AS n FROM ({_L}) GROUP BY src", LINE12)
    out["win_moving_range"] = _t("events", lambda t: t.select("event_id", F.count("*").over(hour()).alias("n")), f"SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY {seconds} RANGE BETWEEN 86400 PRECEDING AND CURRENT ROW) AS n FROM events")
    out["sort_global"] = _g(lambda e: e.orderBy("src", F.desc("dst")), f"SELECT src, dst FROM ({_G}) ORDER BY src, dst DESC")
    out["sort_limit"] = _g(lambda e: e.orderBy(F.desc("src"), "dst").limit(25), f"SELECT src, dst FROM ({_G}) ORDER BY src DESC, dst LIMIT 25")
    out["topk_global"] = _g(lambda e: e.groupBy("src").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "src").limit(10), f"SELECT src, count(*) AS n FROM ({_L}) GROUP BY src ORDER BY n DESC, src LIMIT 10", LINE12)
    out["topk_group"] = _t("part", lambda t: t.withColumn("k", F.row_number().over(W.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey"))).where("k <= 3").select("p_brand", "p_partkey"), "SELECT p_brand, p_partkey FROM (SELECT *, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS k FROM part) WHERE k <= 3")
    out["offset"] = _g(lambda e: e.orderBy("src", "dst").offset(40).limit(20), f"SELECT src, dst FROM ({_G}) ORDER BY src, dst LIMIT 20 OFFSET 40")
    out["sample_nodes"] = (lambda s, d: load_table(s, d, "part").select("p_partkey").sample(0.1, seed=7), None)
    out["sample_nodes_hash"] = _t("part", lambda t: t.where(F.substring(F.md5(F.col("p_partkey").cast("string")), 1, 1) == "a").select("p_partkey"), "SELECT p_partkey FROM part WHERE md5(CAST(p_partkey AS VARCHAR))[1] = 'a'")

    def pairs_of_sets(e: DataFrame) -> DataFrame:
        s = _sets(e)
        return s.select(F.col("src").alias("a"), F.col("succ").alias("x")).join(s.select(F.col("src").alias("b"), F.col("succ").alias("y")), F.col("b") == F.col("a") + 1)

    joined = f"WITH {_SETS}, j AS (SELECT p.src AS a, p.succ AS x, q.succ AS y FROM s p JOIN s q ON q.src = p.src + 1) SELECT a,"
    text = lambda c: F.array_join(F.array_sort(c), ",")
    out["fn_array_set"] = _g(lambda e: pairs_of_sets(e).select("a", text(F.array_union("x", "y")).alias("u"), text(F.array_except("x", "y")).alias("m"), text(F.array_intersect("x", "y")).alias("i"), F.arrays_overlap("x", "y").alias("o"), F.array_contains("x", 5).alias("c")), f"{joined} array_to_string(list_sort(list_distinct(list_concat(x, y))), ',') AS u, array_to_string(list_sort(list_filter(x, lambda v: NOT list_contains(y, v))), ',') AS m, array_to_string(list_sort(list_intersect(x, y)), ',') AS i, list_has_any(x, y) AS o, list_contains(x, 5) AS c FROM j", LINE12)
    out["fn_array_hof"] = _g(lambda e: _sets(e).select("src", text(F.transform("succ", lambda v: v * 2)).alias("t"), F.size(F.filter("succ", lambda v: v % 2 == 0)).cast("bigint").alias("f"), F.exists("succ", lambda v: v > 1000).alias("x"), F.forall("succ", lambda v: v < 1500).alias("a"), F.aggregate("succ", F.lit(0).cast("bigint"), lambda s, v: s + v).alias("s")), f"WITH {_SETS} SELECT src, array_to_string(list_transform(succ, lambda v: v * 2), ',') AS t, len(list_filter(succ, lambda v: v % 2 = 0)) AS f, len(list_filter(succ, lambda v: v > 1000)) > 0 AS x, len(list_filter(succ, lambda v: v >= 1500)) = 0 AS a, CAST(list_sum(succ) AS BIGINT) AS s FROM s", LINE12)
    out["fn_array_shape"] = _g(lambda e: _sets(e).select("src", F.size("succ").cast("bigint").alias("n"), F.posexplode(F.slice("succ", 1, 2)).alias("at", "v")), f"WITH {_SETS} SELECT src, len(succ) AS n, CAST(i - 1 AS INTEGER) AS at, succ[i] AS v FROM s, range(1, 3) r(i) WHERE i <= len(succ)", LINE12)
    out["fn_map"] = _g(lambda e: e.groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("dst", (F.col("dst") * 3).alias("q")))).alias("m")).select("src", F.size(F.map_filter("m", lambda k, v: v > 300)).cast("bigint").alias("n"), F.array_max(F.map_keys(F.transform_values("m", lambda k, v: v + 1))).alias("top")), f"SELECT src, count(*) FILTER (WHERE dst * 3 > 300) AS n, max(dst) AS top FROM ({_L}) GROUP BY src", LINE12)
    out["fn_struct"] = _g(lambda e: e.groupBy("src").agg(F.max(F.struct((F.col("dst") % 10).alias("d"), "dst")).alias("m")).select("src", "m.d", "m.dst"), f"SELECT src, max(dst % 10) AS d, arg_max(dst, (dst % 10, dst)) AS dst FROM ({_L}) GROUP BY src", LINE12)
    out["fn_json"] = _t("events", lambda t: t.select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k"), F.from_json("props", "k bigint")["k"].alias("k2")), "SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k, CAST(json_extract(props, '$.k') AS BIGINT) AS k2 FROM events")
    out["fn_string"] = _t("pages", lambda t: t.select("page_id", F.split("url", "/")[2].alias("host"), F.substring_index("url", "/", -1).alias("tail"), F.upper(F.regexp_extract("url", "[.]([a-z]+)/", 1)).alias("tld"), F.md5("url").alias("h"), F.length("url").cast("bigint").alias("n")), "SELECT page_id, string_split(url, '/')[3] AS host, string_split(url, '/')[-1] AS tail, upper(regexp_extract(url, '[.]([a-z]+)/', 1)) AS tld, md5(url) AS h, length(url) AS n FROM pages")
    out["fn_url"] = _t("pages", lambda t: t.select("page_id", F.parse_url("url", F.lit("HOST")).alias("host"), F.parse_url("url", F.lit("PATH")).alias("path")), "SELECT page_id, regexp_extract(url, '://([^/?#]*)', 1) AS host, regexp_extract(url, '://[^/?#]*([^?#]*)', 1) AS path FROM pages")
    out["fn_date"] = _t("orders", lambda t: t.select("o_orderkey", F.date_trunc("month", "o_orderdate").cast("date").alias("m"), F.datediff(F.lit("1998-12-31").cast("date"), "o_orderdate").cast("bigint").alias("n"), F.date_add("o_orderdate", 30).alias("due"), F.year("o_orderdate").cast("bigint").alias("y")), "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, date_diff('day', CAST(o_orderdate AS DATE), DATE '1998-12-31') AS n, CAST(CAST(o_orderdate AS DATE) + 30 AS DATE) AS due, year(o_orderdate) AS y FROM orders")
    out["fn_math"] = _t("part", lambda t: t.select("p_partkey", F.pmod(F.col("p_partkey") - 500, F.lit(7)).cast("bigint").alias("m"), F.floor(F.col("p_partkey") / 13).alias("f"), F.ceil(F.col("p_partkey") / 13).alias("c"), F.floor(F.sqrt(F.col("p_partkey").cast("double"))).alias("r")), "SELECT p_partkey, ((p_partkey - 500) % 7 + 7) % 7 AS m, CAST(floor(p_partkey / 13.0) AS BIGINT) AS f, CAST(ceil(p_partkey / 13.0) AS BIGINT) AS c, CAST(floor(sqrt(p_partkey)) AS BIGINT) AS r FROM part")
    out["fn_bits"] = _g(lambda e: e.select("src", "dst", F.bit_count("src").cast("bigint").alias("n"), F.shiftright("src", 3).alias("r"), F.col("src").bitwiseAND(F.col("dst")).alias("a"), F.bitmap_bit_position(F.col("dst") + 1).alias("p")), f"SELECT src, dst, CAST(bit_count(src) AS BIGINT) AS n, src >> 3 AS r, src & dst AS a, dst AS p FROM ({_G})")
    out["fn_decimal"] = _t("part", lambda t: t.select("p_partkey", F.try_multiply(F.lit("9" * 30).cast("decimal(38,0)"), (F.col("p_partkey") * 1_000_000_000).cast("decimal(20,0)")).isNull().alias("over"), F.try_add(F.col("p_partkey").cast("decimal(20,0)"), F.lit(1).cast("decimal(20,0)")).cast("bigint").alias("s")), "SELECT p_partkey, p_partkey > 0 AS over, p_partkey + 1 AS s FROM part")
    out["fn_conditional"] = _g(lambda e: e.select("src", "dst", F.coalesce(F.nullif(F.col("dst"), F.lit(0)), F.lit(-1)).alias("c"), F.greatest("src", F.col("dst") * 2).alias("g"), F.least("src", F.col("dst") * 2).alias("l")), f"SELECT src, dst, CASE WHEN dst = 0 THEN -1 ELSE dst END AS c, greatest(src, dst * 2) AS g, least(src, dst * 2) AS l FROM ({_G})")
    out["fn_bucket"] = _t("part", lambda t: t.select("p_partkey", F.width_bucket(F.col("p_retailprice"), F.lit(0.0), F.lit(4000.0), F.lit(8).cast("int")).cast("bigint").alias("b")), "SELECT p_partkey, CAST(floor(p_retailprice / 500.0) AS BIGINT) + 1 AS b FROM part")
    out["containment_rollup"] = (lambda s, d: graph(s, d, CONTAINMENT).groupBy("src").agg(F.count("*").alias("n")).groupBy("n").agg(F.count("*").alias("n_nodes")), f"SELECT n, count(*) AS n_nodes FROM (SELECT src, count(*) AS n FROM ({plain(CONTAINMENT)}) GROUP BY src) GROUP BY n")
    return out
