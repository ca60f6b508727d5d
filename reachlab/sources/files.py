"""Readers of arc files, a source of random graphs, and writers of closures."""

from __future__ import annotations

import hashlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.datasource import DataSource, DataSourceReader, InputPartition

from reachlab.schemas import GraphError
from reachlab.session import fresh_path
from reachlab.sources.graphs import LINE12, graph, load_table, plain

EDGE_DDL = "src bigint, dst bigint"


def from_adjacency(df: DataFrame, node: str = "src", successors: str = "succ") -> DataFrame:
    return df.select(F.col(node).alias("src"), F.explode(successors).alias("dst"))


def read_edges(spark: SparkSession, path: str, format: str = "parquet") -> DataFrame:
    """Arcs from parquet, orc, json, csv (with header) or text (a node, a colon, its successors separated by spaces)."""
    if format == "text":
        lines = spark.read.text(path).select(F.split("value", ":").alias("x")).where(F.size("x") == 2)
        ids = lines.select(F.trim(F.col("x")[0]).cast("bigint").alias("src"), F.transform(F.filter(F.split(F.col("x")[1], " +"), lambda v: v != ""), lambda v: v.cast("bigint")).alias("succ"))
        return from_adjacency(ids)
    if format not in ("parquet", "orc", "json", "csv"):
        raise GraphError(f"no reader for {format}")
    reader = spark.read.schema(EDGE_DDL)
    return (reader.option("header", True) if format == "csv" else reader).format(format).load(path)


def drawn(seed: int | str, v: int, degree: int) -> list[int]:
    """Up to `degree` distinct numbers below v, the same for the same seed."""
    return sorted({int.from_bytes(hashlib.blake2b(f"{seed}:{v}:{k}".encode(), digest_size=8).digest(), "little") % v for k in range(degree)}) if v > 0 else []


class _Nodes(InputPartition):
    def __init__(self, low: int, high: int):
        super().__init__((low, high))
        self.low, self.high = low, high


class _RandomDagReader(DataSourceReader):
    def __init__(self, options: dict):
        self.n, self.degree, self.parts = int(options.get("n", 100)), int(options.get("degree", 2)), int(options.get("partitions", 4))
        self.seed = options.get("seed", "0")

    def partitions(self) -> list[_Nodes]:
        step = -(-self.n // self.parts)
        return [_Nodes(k, min(self.n, k + step)) for k in range(0, self.n, step)]

    def read(self, partition: _Nodes) -> Iterator[tuple]:
        for v in range(partition.low, partition.high):
            for u in drawn(self.seed, v, self.degree):
                yield v, u


class RandomDag(DataSource):
    """Acyclic random graph of n nodes with about `degree` arcs each, made range by range on the executors."""

    @classmethod
    def name(cls) -> str:
        return "random_dag"

    def schema(self) -> str:
        return EDGE_DDL

    def reader(self, schema) -> DataSourceReader:
        return _RandomDagReader(self.options)


def random_dag(spark: SparkSession, n: int, degree: int, partitions: int = 4, seed: int = 0) -> DataFrame:
    spark.dataSource.register(RandomDag)
    return spark.read.format("random_dag").option("n", n).option("degree", degree).option("partitions", partitions).option("seed", seed).load()


def random_dag_over(nodes: DataFrame, degree: int, seed: int = 0) -> DataFrame:
    """The same arcs for the nodes of a table (node), numbers from 0 on, where the table's tasks read them."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            arcs = [(v, u) for v in b.column(0).to_pylist() for u in drawn(seed, v, degree)]
            yield pa.record_batch([pa.array([a[0] for a in arcs], pa.int64()), pa.array([a[1] for a in arcs], pa.int64())], names=["src", "dst"])

    return nodes.select("node").mapInArrow(run, EDGE_DDL)


def write_closure(tc: DataFrame, path: str, mode: str = "pairs", block: str | None = None) -> None:
    """pairs: rows, sorted; arrays: a sorted successor list for each source; bitmaps: bit sets of 32,768 nodes. With
    block (an expression over src) partitioned by it, so that readers of lower rows skip the rest."""
    part = ["block"] if block else []
    rows = tc.withColumn("block", F.expr(block)) if block else tc
    if mode == "pairs":
        out = rows.sortWithinPartitions(*part, "src", "dst")
    elif mode == "arrays":
        out = rows.groupBy(*part, "src").agg(F.array_sort(F.collect_list("dst")).alias("succ"))
    elif mode == "bitmaps":
        out = rows.groupBy(*part, "src", F.bitmap_bucket_number(F.col("dst") + 1).alias("bucket")).agg(F.bitmap_construct_agg(F.bitmap_bit_position(F.col("dst") + 1)).alias("bits"))
    else:
        raise GraphError(f"no such layout: {mode}")
    writer = out.write.mode("errorifexists")
    (writer.partitionBy("block") if block else writer).parquet(path)


def read_closure(spark: SparkSession, path: str, mode: str = "pairs", block_lt: int | None = None) -> DataFrame:
    rows = spark.read.parquet(path)
    if block_lt is not None:
        rows = rows.where(F.col("block") < block_lt)
    if mode == "pairs":
        return rows.select("src", "dst")
    if mode == "arrays":
        return from_adjacency(rows)

    def unpack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            for src, bucket, bits in zip(*(c.to_pylist() for c in b.columns), strict=True):
                dst = np.flatnonzero(np.unpackbits(np.frombuffer(bits, np.uint8), bitorder="little")) + (bucket - 1) * 32768
                yield pa.record_batch([pa.array(np.full(len(dst), src), pa.int64()), pa.array(dst, pa.int64())], names=["src", "dst"])

    return rows.select("src", "bucket", "bits").mapInArrow(unpack, EDGE_DDL)


def save_bucketed(df: DataFrame, name: str, n: int, *keys: str) -> DataFrame:
    df.write.mode("overwrite").bucketBy(n, *keys).sortBy(*keys).saveAsTable(name)
    return df.sparkSession.table(name)


def entries() -> dict[str, tuple[Callable, str | None]]:
    sql = f"SELECT src, dst FROM ({plain(LINE12)})"

    def through(write: Callable[[DataFrame, str], None], read: Callable[[SparkSession, str], DataFrame]) -> Callable:
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            path = fresh_path(spark, "file")
            write(graph(spark, sf_dir, LINE12), path)
            return read(spark, path)

        return run

    out: dict[str, tuple[Callable, str | None]] = {}
    for f in ("parquet", "csv", "json", "orc"):
        out[f"src_{f}_roundtrip"] = (through(lambda e, p, f=f: e.write.format(f).option("header", True).save(p), lambda s, p, f=f: read_edges(s, p, f)), sql)
    lines = lambda e: e.groupBy("src").agg(F.array_join(F.collect_list(F.col("dst").cast("string")), " ").alias("x")).select(F.concat(F.col("src").cast("string"), F.lit(": "), "x"))
    out["src_text_adjacency"] = (through(lambda e, p: lines(e).write.text(p), lambda s, p: read_edges(s, p, "text")), sql)
    out["src_random_dag"] = (lambda s, d: random_dag_over(load_table(s, d, "orders").select(F.col("o_orderkey").alias("node")), 3), None)
    for mode in ("pairs", "arrays", "bitmaps"):
        out[f"sink_closure_{mode}"] = (through(lambda e, p, m=mode: write_closure(e, p, m), lambda s, p, m=mode: read_closure(s, p, m)), sql)
    out["sink_closure_blocks"] = (through(lambda e, p: write_closure(e, p, block="CAST(src DIV 200 AS INT)"), lambda s, p: read_closure(s, p, block_lt=3)), f"{sql} WHERE src // 200 < 3")

    def bucketed(spark: SparkSession, sf_dir: str) -> DataFrame:
        e = graph(spark, sf_dir, LINE12)
        tag = fresh_path(spark, "t").rsplit("-", 1)[1][:12]
        a, b = save_bucketed(e.withColumnRenamed("dst", "mid"), f"arcs_by_dst_{tag}", 4, "mid"), save_bucketed(e.withColumnRenamed("src", "mid"), f"arcs_by_src_{tag}", 4, "mid")
        return a.join(b, "mid").select("src", "dst").distinct()

    out["bucketed_join"] = (bucketed, f"WITH e AS ({plain(LINE12)}) SELECT DISTINCT a.src, b.dst FROM e a JOIN e b ON a.dst = b.src")
    return out
