"""Closures and windows over arcs that arrive as a stream."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from reachlab.operators import iterative
from reachlab.schemas import TooLarge
from reachlab.session import fresh_path, materialize
from reachlab.sources.graphs import load_table

EVENT_DDL = "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string"


def closure_insert(tc: DataFrame, new: DataFrame) -> DataFrame:
    """Pairs that new arcs add to a closure. A new path alternates old pairs and new arcs, so each round puts old pairs
    before and after, until nothing is new."""
    tc, new = materialize(tc), materialize(new.select("src", "dst").distinct())
    before = new.union(iterative._compose(tc, new)).distinct()
    steps = materialize(before.union(iterative._compose(before, tc)).distinct())
    total = delta = materialize(steps.join(tc, ["src", "dst"], "left_anti"))
    while not delta.isEmpty():
        delta = materialize(iterative._compose(delta, steps).distinct().join(total.union(tc), ["src", "dst"], "left_anti"))
        total = materialize(total.union(delta))
    return total


def stream_closure(arcs: DataFrame, out: str, checkpoint: str):
    """Keeps the closure of all arcs so far under `out`, a folder for each batch with the pairs it added. A batch that
    runs again finds its folder and does nothing."""
    spark = arcs.sparkSession

    def on_batch(batch: DataFrame, number: int) -> None:
        path = spark._jvm.org.apache.hadoop.fs.Path(f"{out}/batch={number}/_SUCCESS")
        files = path.getFileSystem(spark._jsc.hadoopConfiguration())
        if files.exists(path):
            return
        earlier = [f"{out}/batch={k}" for k in range(number)]
        have = [p for p in earlier if files.exists(spark._jvm.org.apache.hadoop.fs.Path(p))]
        tc = spark.read.schema("src bigint, dst bigint").parquet(*have) if have else spark.createDataFrame([], "src bigint, dst bigint")
        closure_insert(tc, batch).write.mode("overwrite").parquet(f"{out}/batch={number}")

    return arcs.writeStream.foreachBatch(on_batch).option("checkpointLocation", checkpoint).trigger(availableNow=True).start()


def windowed_edges(events: DataFrame, kind: str = "tumbling", delay: str = "1 hour", gap: str = "2 hours") -> DataFrame:
    """Events per window and user: tumbling (6 hours), sliding (6 hours by 3) or session windows."""
    at = events.withColumn("at", F.col("ts").cast("timestamp")).withWatermark("at", delay)
    window = {"tumbling": lambda: F.window("at", "6 hours"), "sliding": lambda: F.window("at", "6 hours", "3 hours"), "session": lambda: F.session_window("at", gap)}[kind]()
    return at.groupBy(window.alias("w"), "user_id").agg(F.count("*").alias("n"))


def _files(spark: SparkSession, sf_dir: str, n: int = 4) -> str:
    """The events as a folder of files, in order of time."""
    path = fresh_path(spark, "events")
    table = load_table(spark, sf_dir, "events")
    table.repartitionByRange(n, "ts").write.parquet(path)
    return path


def _run(spark: SparkSession, df: DataFrame, mode: str) -> DataFrame:
    """The whole result of a stream over files that are there."""
    out, mark = fresh_path(spark, "stream"), fresh_path(spark, "mark")
    if mode == "append":
        query = df.writeStream.format("parquet").option("path", out).option("checkpointLocation", mark).outputMode("append").trigger(availableNow=True).start()
        query.awaitTermination()
        return spark.read.schema(df.schema).parquet(out)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(out)

    df.writeStream.foreachBatch(keep).option("checkpointLocation", mark).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(out)


def late_counts(spark: SparkSession, events: DataFrame, held: str, n: int = 3) -> DataFrame:
    """(counted, dropped, windows): the events in n files in order of time, and as the last file those that are held back,
    one file to a batch. Held-back events whose window the watermark has closed by then are dropped; all others count.
    A file source takes files by their time of writing, so they are written one after the other."""
    path, out = fresh_path(spark, "late"), fresh_path(spark, "stream")
    events = events.withColumn("__held", F.coalesce(F.expr(held), F.lit(False))).withColumn("__at", F.unix_timestamp(F.col("ts").cast("timestamp")))
    bounds = events.where("NOT __held").approxQuantile("__at", [k / n for k in range(1, n)], 0.0)
    piece = sum(((F.col("__at") > b).cast("int") for b in bounds), F.lit(0))
    events = events.withColumn("__piece", F.when(F.col("__held"), n).otherwise(piece))
    for k in range(n + 1):
        events.where(F.col("__piece") == k).drop("__held", "__at", "__piece").coalesce(1).write.mode("append").parquet(path)
    stream = spark.readStream.schema(EVENT_DDL).option("maxFilesPerTrigger", 1).parquet(path)

    def keep(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    counts = windowed_edges(stream, "tumbling")
    counts.writeStream.foreachBatch(keep).option("checkpointLocation", fresh_path(spark, "mark")).outputMode("update").trigger(availableNow=True).start().awaitTermination()
    # a window's count only grows, so its largest is its last
    last = spark.read.schema(counts.schema).parquet(f"{out}/batch=*").groupBy("w", "user_id").agg(F.max("n").alias("n"))
    total = events.count()
    return last.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("counted"), F.count("*").alias("windows")).select("counted", (F.lit(total) - F.col("counted")).alias("dropped"), "windows")


#: Pairs of one group's closure that its state may hold.
STATE_PAIRS = 200_000


def stateful_reach(arcs: DataFrame, ttl: str | None = None) -> DataFrame:
    """(g, src, dst): the pairs that each arc (g, src, dst) of a stream adds to the closure of its group, whose state is the
    closure so far. Groups are independent and small (STATE_PAIRS). With a ttl (in processing time, such as "1 hour") a
    group that gets nothing for so long is forgotten."""

    def grow(key: tuple, tables: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        if state.hasTimedOut:
            state.remove()
            return
        before, after = {}, {}
        if state.exists:
            for a, b in zip(*state.get, strict=True):
                after.setdefault(a, set()).add(b)
                before.setdefault(b, set()).add(a)
        made = []
        for table in tables:
            for a, b in zip(table["src"].tolist(), table["dst"].tolist(), strict=True):
                if b in after.get(a, ()):
                    continue
                for x in [a, *before.get(a, ())]:
                    for y in [b, *after.get(b, ())]:
                        if y not in after.setdefault(x, set()):
                            after[x].add(y)
                            before.setdefault(y, set()).add(x)
                            made.append((key[0], x, y))
        pairs = [(a, b) for a, bs in after.items() for b in bs]
        if len(pairs) > STATE_PAIRS:
            raise TooLarge(f"group {key[0]} has more than {STATE_PAIRS} pairs")
        state.update(tuple(map(list, zip(*pairs, strict=True))) if pairs else ([], []))
        if ttl:
            state.setTimeoutDuration(ttl)
        yield pd.DataFrame(made, columns=["g", "src", "dst"])

    timeout = GroupStateTimeout.ProcessingTimeTimeout if ttl else GroupStateTimeout.NoTimeout
    return arcs.groupBy("g").applyInPandasWithState(grow, "g bigint, src bigint, dst bigint", "src array<bigint>, dst array<bigint>", "append", timeout)


def interval_join(left: DataFrame, right: DataFrame, seconds: int, delay: str = "1 hour") -> DataFrame:
    """(user_id, l, r): events of two streams (user_id, at, id) where the second comes at most so many seconds after the first.
    Both have watermarks, so that state older than the interval goes."""
    a = left.select(F.col("user_id"), F.col("at").alias("a"), F.col("id").alias("l")).withWatermark("a", delay)
    b = right.select(F.col("user_id").alias("user"), F.col("at").alias("b"), F.col("id").alias("r")).withWatermark("b", delay)
    near = (F.col("user_id") == F.col("user")) & (F.col("b") >= F.col("a")) & (F.col("b") <= F.col("a") + F.make_dt_interval(F.lit(0), F.lit(0), F.lit(0), F.lit(seconds)))
    return a.join(b, near).select("user_id", "l", "r")


def entries() -> dict[str, tuple[Callable, str | None]]:
    out: dict[str, tuple[Callable, str | None]] = {}

    def windows(kind: str) -> Callable:
        def run(spark: SparkSession, sf_dir: str) -> DataFrame:
            stream = spark.readStream.schema(EVENT_DDL).option("maxFilesPerTrigger", 2).parquet(_files(spark, sf_dir))
            found = _run(spark, windowed_edges(stream, kind), "complete")
            return found.select(F.unix_timestamp("w.start").alias("start"), "user_id", "n")

        return run

    seconds = "CAST(floor(epoch(ts)) AS BIGINT)"
    out["stream_tumbling"] = (windows("tumbling"), f"SELECT {seconds} // 21600 * 21600 AS start, user_id, count(*) AS n FROM events GROUP BY ALL")
    out["stream_sliding"] = (windows("sliding"), f"SELECT {seconds} // 10800 * 10800 - k * 10800 AS start, user_id, count(*) AS n FROM events, range(0, 2) r(k) GROUP BY ALL")
    out["stream_session"] = (windows("session"), "SELECT min(CAST(floor(epoch(ts)) AS BIGINT)) AS start, user_id, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS g FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 2 HOURS THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, g")

    def insert(spark: SparkSession, sf_dir: str) -> DataFrame:
        from reachlab.sources.graphs import LINE12, graph

        folder = fresh_path(spark, "arcs")
        graph(spark, sf_dir, LINE12).repartition(2, "dst").write.parquet(folder)
        stream = spark.readStream.schema("src bigint, dst bigint").option("maxFilesPerTrigger", 1).parquet(folder)
        closures = fresh_path(spark, "closures")
        stream_closure(stream, closures, fresh_path(spark, "mark")).awaitTermination()
        return spark.read.schema("src bigint, dst bigint, batch int").parquet(closures).select("src", "dst")

    from reachlab.sources.graphs import LINE12, plain

    out["stream_insert"] = (insert, f"WITH RECURSIVE e AS ({plain(LINE12)}), tc(src, dst) AS (SELECT src, dst FROM e UNION SELECT tc.src, e.dst FROM tc JOIN e ON tc.dst = e.src) SELECT src, dst FROM tc")

    def late(spark: SparkSession, sf_dir: str) -> DataFrame:
        """Every 97th event comes with the last file."""
        return late_counts(spark, load_table(spark, sf_dir, "events"), "event_id % 97 = 0")

    out["stream_late"] = (late, None)

    def reach(spark: SparkSession, sf_dir: str) -> DataFrame:
        folder = fresh_path(spark, "turns")
        graph(spark, sf_dir, TURN_CHAIN).selectExpr("src DIV 100 AS g", "src", "dst").repartition(3, "dst").write.parquet(folder)
        stream = spark.readStream.schema("g bigint, src bigint, dst bigint").option("maxFilesPerTrigger", 1).parquet(folder)
        return _run(spark, stateful_reach(stream), "append")

    from reachlab.sources.graphs import TURN_CHAIN, graph

    out["stream_reach"] = (reach, f"WITH RECURSIVE e AS ({plain(TURN_CHAIN)}), tc(src, dst) AS (SELECT src, dst FROM e UNION SELECT tc.src, e.dst FROM tc JOIN e ON tc.dst = e.src) SELECT src // 100 AS g, src, dst FROM tc")

    def interval(spark: SparkSession, sf_dir: str) -> DataFrame:
        path = _files(spark, sf_dir)
        of = lambda kind: spark.readStream.schema(EVENT_DDL).parquet(path).where(F.col("event_type") == kind).select("user_id", F.col("ts").cast("timestamp").alias("at"), F.col("event_id").alias("id"))
        return _run(spark, interval_join(of("click"), of("purchase"), 3600), "append")

    out["stream_interval_join"] = (interval, "SELECT a.user_id, a.event_id AS l, b.event_id AS r FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 3600 SECONDS")
    return out
