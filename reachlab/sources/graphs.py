"""Workload graphs over the given tables. Each is one SELECT that this engine and other SQL engines read alike; the
tables' names stand in braces."""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from reachlab.operators.relation import numbered

#: Lines in a total order: (order, line number) is not a key.
_LINES = "l_orderkey, l_linenumber, l_suppkey, l_quantity, l_extendedprice"


def random_dag_sql(n: int, degree: int, weighted: bool = False) -> str:
    """Acyclic random graph of n nodes: the first `degree` lines of each part lead to order number modulo part number."""
    lines = f"SELECT l_partkey AS src, l_orderkey % l_partkey AS dst, CAST(l_quantity AS BIGINT) AS q, row_number() OVER (PARTITION BY l_partkey ORDER BY {_LINES}) AS k FROM {{lineitem}} WHERE l_partkey >= 1 AND l_partkey < {n}"
    if weighted:
        return f"SELECT src, dst, CAST(sum(1 + q % 3) AS BIGINT) AS w FROM ({lines}) x WHERE k <= {degree} GROUP BY src, dst"
    return f"SELECT DISTINCT src, dst FROM ({lines}) x WHERE k <= {degree}"


def random_digraph_sql(n: int, degree: int) -> str:
    """Random graph with cycles, without self loops."""
    return f"SELECT DISTINCT src, dst FROM (SELECT l_partkey AS src, l_orderkey % {n} AS dst, row_number() OVER (PARTITION BY l_partkey ORDER BY {_LINES}) AS k FROM {{lineitem}} WHERE l_partkey >= 1 AND l_partkey < {n}) x WHERE k <= {degree} AND src <> dst"


ORDER_BOM = "SELECT DISTINCT src, dst FROM (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_partkey DESC) AS dst FROM (SELECT DISTINCT l_orderkey, l_partkey FROM {lineitem}) y) x WHERE dst IS NOT NULL"
#: From the part of an order's line 1 to that of its line 2, where the first has the larger key.
LINE12 = "SELECT DISTINCT a.l_partkey AS src, b.l_partkey AS dst FROM {lineitem} a JOIN {lineitem} b ON a.l_orderkey = b.l_orderkey WHERE a.l_linenumber = 1 AND b.l_linenumber = 2 AND a.l_partkey > b.l_partkey"
NATION_TRADE = "SELECT DISTINCT CAST(s_nationkey AS BIGINT) AS src, CAST(c_nationkey AS BIGINT) AS dst FROM {lineitem} JOIN {orders} ON l_orderkey = o_orderkey JOIN {customer} ON o_custkey = c_custkey JOIN {supplier} ON l_suppkey = s_suppkey WHERE l_discount BETWEEN 0.095 AND 0.105 AND l_quantity >= 49"
USER_HANDOFF = "SELECT DISTINCT src, dst FROM (SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM {events} WHERE event_type = 'purchase') x WHERE dst IS NOT NULL AND src <> dst"
EVENT_CHAIN = "SELECT src, dst FROM (SELECT event_id AS src, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst FROM {events}) x WHERE dst IS NOT NULL"
TURN_CHAIN = "SELECT a.conv_id * 100 + a.turn AS src, b.conv_id * 100 + b.turn AS dst FROM {conversations} a JOIN {conversations} b ON a.conv_id = b.conv_id AND a.turn = b.turn + 1"
COPY_RING = "SELECT src, dst FROM (SELECT doc_id AS src, coalesce(lead(doc_id) OVER (PARTITION BY text ORDER BY doc_id), min(doc_id) OVER (PARTITION BY text)) AS dst FROM {documents}) x WHERE src <> dst"
CONTAINMENT = "SELECT CAST(r_regionkey AS BIGINT) + 1 AS src, CAST(n_nationkey AS BIGINT) + 100 AS dst FROM {nation} JOIN {region} ON n_regionkey = r_regionkey UNION ALL SELECT CAST(c_nationkey AS BIGINT) + 100, c_custkey + 1000 FROM {customer} UNION ALL SELECT o_custkey + 1000, o_orderkey + 10000000 FROM {orders} UNION ALL SELECT DISTINCT l_orderkey + 10000000, -1 - l_partkey FROM {lineitem}"
#: Documents lead to the items whose text they hold (the benchmark is the small side), and to their copies.
DOC_BENCHMARK = f"SELECT doc_id AS src, -1 - item_id AS dst FROM {{documents}} d JOIN {{benchmark}} b ON length(b.text) > 0 AND position(b.text IN d.text) > 0 UNION ALL {COPY_RING}"
_PATH = "regexp_replace(regexp_replace(url, '^[a-z]+://', ''), '[?#].*$|/$', '')"
URL_TREE = f"SELECT DISTINCT p AS src, regexp_replace(p, '/[^/]*$', '') AS dst FROM (SELECT {_PATH} AS p FROM {{pages}} UNION SELECT regexp_replace({_PATH}, '/[^/]*$', '') FROM {{pages}}) x WHERE p LIKE '%/%'"


def tables_in(sql: str) -> set[str]:
    return set(re.findall(r"\{(\w+)\}", sql))


def graph(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    return spark.sql(sql, **{t: load_table(spark, sf_dir, t) for t in tables_in(sql)})


def load_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def plain(sql: str) -> str:
    """The same SELECT over views of the tables' names."""
    return re.sub(r"\{(\w+)\}", r"\1", sql)


def user_handoff(spark: SparkSession, sf_dir: str) -> DataFrame:
    """USER_HANDOFF without a window over all purchases: they are numbered in range partitions, and neighbours are joined."""
    bought = load_table(spark, sf_dir, "events").where("event_type = 'purchase'").select("ts", "event_id", "user_id")
    placed = numbered(bought, "ts", "event_id")
    after = placed.select((F.col("rank") - 1).alias("rank"), F.col("user_id").alias("dst"))
    return placed.select("rank", F.col("user_id").alias("src")).join(after, "rank").where("src != dst").select("src", "dst").distinct()


#: Vectors of a block that all others are compared with in one pass.
KNN_BLOCK = 4096
#: Vectors whose products with a block are held at a time.
KNN_ROWS = 1024


def knn_sql(k: int, dag: bool = False) -> str:
    """The same graph for other SQL engines: all pairs."""
    return f"SELECT src, dst FROM (SELECT a.vec_id AS src, b.vec_id AS dst, row_number() OVER (PARTITION BY a.vec_id ORDER BY list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) DESC, b.vec_id) AS r FROM {{embeddings}} a JOIN {{embeddings}} b ON a.vec_id <> b.vec_id) x WHERE r <= {k}" + (" AND src > dst" if dag else "")


def knn(spark: SparkSession, sf_dir: str, k: int, dag: bool = False, block: int = KNN_BLOCK) -> DataFrame:
    """Each vector leads to the k others with the largest cosine, among equals those with the smallest numbers; dag keeps arcs
    to smaller numbers. Exact: all vectors against all, a block of bounded size at a time, so the work is quadratic."""
    vectors = load_table(spark, sf_dir, "embeddings").where("embedding IS NOT NULL").select("vec_id", F.col("embedding").cast("array<double>").alias("v"))
    blocks = max(1, -(-vectors.count() // block))

    def near(rows: list) -> DataFrame:
        ids = np.asarray([r["vec_id"] for r in rows], np.int64)
        right = np.asarray([r["v"] for r in rows])
        right = right / np.linalg.norm(right, axis=1, keepdims=True)

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            for b in batches:
                src = b.column(0).to_numpy()
                left = np.stack(b.column(1).to_numpy(zero_copy_only=False)) if len(src) else np.empty((0, right.shape[1]))
                left = left / np.linalg.norm(left, axis=1, keepdims=True)
                for low in range(0, len(src), KNN_ROWS):
                    own = src[low : low + KNN_ROWS]
                    cos = left[low : low + KNN_ROWS] @ right.T
                    cos[(own[:, None] == ids[None, :]) | np.isnan(cos)] = -np.inf
                    # only what reaches a row's k-th largest value, ties with it included, is sorted
                    most = min(k, len(ids))
                    i, j = np.nonzero((cos >= np.partition(cos, -most, axis=1)[:, -most, None]) & (cos > -np.inf))
                    order = np.lexsort((ids[j], -cos[i, j], i))
                    i, j = i[order], j[order]
                    kept = np.arange(len(i)) - np.searchsorted(i, i) < k
                    i, j = i[kept], j[kept]
                    yield pa.record_batch([pa.array(own[i], pa.int64()), pa.array(ids[j], pa.int64()), pa.array(cos[i, j])], names=["src", "dst", "cosine"])

        return vectors.mapInArrow(run, "src bigint, dst bigint, cosine double")

    found = None
    for number in range(blocks):
        part = vectors.where(F.pmod(F.xxhash64("vec_id"), F.lit(blocks)) == number).collect()
        if part:
            found = near(part) if found is None else found.unionByName(near(part))
    if found is None:
        return spark.createDataFrame([], "src bigint, dst bigint")
    ranked = found.withColumn("r", F.row_number().over(W.partitionBy("src").orderBy(F.desc("cosine"), "dst")))  # k rows a block
    return ranked.where((F.col("r") <= k) & ((F.col("src") > F.col("dst")) if dag else F.lit(True))).select("src", "dst")
