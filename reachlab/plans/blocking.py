"""Blocks: which strip of rows a node belongs to."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachlab.schemas import GraphError
from reachlab.session import materialize


def fixed_blocks(ranks: DataFrame, rows: int) -> DataFrame:
    """(node, rank, block): strips of equally many rows, numbered from 0."""
    return ranks.select("node", "rank", F.floor((F.col("rank") - 1) / rows).cast("int").alias("block"))


def greedy_cuts(sizes: list[int], room: float) -> list[int]:
    """Block of each row when rows are loaded in order until the room is full; a row always fits alone."""
    out, block, load = [], 0, 0
    for k, s in enumerate(sizes):
        if k and load and load + s > room:
            block, load = block + 1, 0
        out.append(block)
        load += s
    return out


def dynamic_blocks(ranks: DataFrame, arcs: DataFrame, memory: int, load_fraction: float = 0.1, row_cost: int = 2) -> DataFrame:
    """(node, rank, block): the loading area takes rows in order while it has room; a row costs its arcs times row_cost.

    The greedy cut is one pass over numbers in rank order, at every size alike: (rank, load) of the rows that have arcs
    stream through one task in order, which holds one batch. What is joined back are the cuts, one row per block.
    """
    if not 0 < load_fraction <= 1:
        raise GraphError("load_fraction is a share of the memory")
    room = memory * load_fraction
    loads = arcs.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("n")).join(ranks, "node").select("rank", (F.col("n") * row_cost).alias("load"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        block, load = 0, 0
        for b in batches:
            cuts = []
            for rank, size in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), strict=True):
                if load and load + size > room:
                    block, load = block + 1, 0
                    cuts.append((block, rank))
                load += size
            yield pa.record_batch([pa.array([c[0] for c in cuts], pa.int32()), pa.array([c[1] for c in cuts], pa.int64())], names=["block", "lo"])

    cuts = [(0, 0), *sorted((r["block"], r["lo"]) for r in loads.repartitionByRange(1, "rank").sortWithinPartitions("rank").mapInArrow(run, "block int, lo bigint").collect())]
    return between_cuts(ranks, [lo for _, lo in cuts])


def between_cuts(ranks: DataFrame, lows: list[int]) -> DataFrame:
    """(node, rank, block) for ranks cut at the given lowest ranks; their number is that of the strips."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            found = np.searchsorted(np.asarray(lows, np.int64), b.column(1).to_numpy(), side="right") - 1
            yield pa.record_batch([b.column(0), b.column(1), pa.array(found, pa.int32())], names=["node", "rank", "block"])

    return ranks.select("node", "rank").mapInArrow(run, "node bigint, rank bigint, block int")


def smaller_blocks(blocks: DataFrame, arcs: DataFrame, most_rows: int, most_arcs: int) -> DataFrame:
    """Blocks of at most so many rows and arcs (a row always fits alone): where one has more, the last rows of it open
    further blocks. blocks: (node, rank, block)."""
    while True:
        per_row = arcs.groupBy(F.col("src").alias("node")).agg(F.count("*").alias("n"))
        sizes = blocks.join(per_row, "node", "left").groupBy("block").agg(F.min("rank").alias("lo"), F.max("rank").alias("hi"), F.count("*").alias("n_rows"), F.coalesce(F.sum("n"), F.lit(0)).alias("n_arcs")).orderBy("lo").collect()
        lows: list[int] = []
        for r in sizes:
            parts = max(-(-r["n_rows"] // most_rows), -(-r["n_arcs"] // most_arcs), 1)
            span = r["hi"] - r["lo"] + 1
            lows += sorted({r["lo"] + span * k // parts for k in range(min(parts, span))})
        if len(lows) == len(sizes):
            return blocks
        blocks = materialize(between_cuts(blocks, lows))


def block_table(blocks: DataFrame) -> DataFrame:
    """(block, lo, hi, n_rows): the only thing about a graph that the driver needs to see, one row per strip."""
    return blocks.groupBy("block").agg(F.min("rank").alias("lo"), F.max("rank").alias("hi"), F.count("*").alias("n_rows"))
