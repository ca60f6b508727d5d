"""The hybrid closure: rows of a topologically ordered graph, strip by strip.

Three savings of work. Only original arcs cause a union (immediate successors). An arc whose target another immediate
successor reaches already is skipped (marking). A strip of rows takes each successor set from outside once (blocking).

A strip is closed in two steps, as its rows are read: first what its off-block arcs fetch from earlier strips, then the
rows of the strip itself in their order, each adding the sets of the rows below it. Marking works in both, separately.
The fetched pairs are dealt out by columns, not by rows: any part of the columns can be closed without the others, so a
strip is as many independent tasks as its bits need, and each fetched pair is moved once. Strips are written once, and
later ones read the strips below only. Strips that fetch nothing from each other are closed in the same job.
"""

from __future__ import annotations

import functools
import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachlab.operators import condense, iterative, kernels
from reachlab.operators.relation import nodes_of
from reachlab.plans import blocking
from reachlab.schemas import PAIRS, CyclicGraph, GraphError
from reachlab.session import Growing, fresh_path, materialize

#: Rows and arcs of a strip, at most: its diagonal is marked in one task, and its targets are broadcast (8 bytes each).
STRIP_ROWS, STRIP_ARCS = 32_768, 1_000_000
#: Strips where their number is not given, unless the graph needs more of them.
STRIPS = 2
#: Bytes of bit sets in a task that closes a part of a strip's columns.
PART_BYTES = 1 << 20
#: Rows of a piece that is numbered, marked and closed in one task, at most: 16 MB of bits.
WHOLE_ROWS = math.isqrt(8 * 16 * PART_BYTES)
#: Strips of rows that don't lead to each other add the fetched sets pair by pair, without bit sets, if that makes no more pairs
#: than this times the elements that all parts of their columns would get.
PAIR_COST = 4
#: Times this in a job that closes so many strips; and strips with off-block arcs up to which jobs close several of them.
MOST_ROOM, MOST_OUTER = 16, 1_000


def marked(arcs: DataFrame, closure: DataFrame) -> DataFrame:
    """Arcs (i, k) whose k another given arc (i, j) reaches through the closure; some of them more than once.

    Only the closure's pairs from a target to a target are looked at, so no successor set is fetched to find out that it
    need not be. What is joined is at most what unions without marking would add, whatever the degrees."""
    arcs = arcs.select("src", "dst")
    targets = arcs.select("dst").distinct()
    between = closure.join(targets, "dst", "left_semi").join(targets.select(F.col("dst").alias("src")), "src", "left_semi")
    return iterative._compose(arcs, between).join(arcs, ["src", "dst"], "left_semi")


def unmarked(arcs: DataFrame, closure: DataFrame) -> DataFrame:
    """Arcs that marking leaves: no other given arc's target reaches theirs."""
    return arcs.select("src", "dst").join(marked(arcs, closure), ["src", "dst"], "left_anti")


def transitive_reduction(dag: DataFrame, closure: DataFrame) -> DataFrame:
    """Arcs that no path through another immediate successor replaces: what basic marking leaves."""
    return unmarked(dag, closure)


def basic_hybrid(dag: DataFrame, immediate: bool = True, marking: bool = True, local_limit: int = kernels.LOCAL_LIMIT) -> DataFrame:
    """Closure of an acyclic graph layer by layer: all rows of a layer are independent, and only lower layers are read.

    Without `immediate`, what a row has gained joins again until nothing is new, as in plain row order.
    """
    dag = materialize(dag.select("src", "dst").distinct())
    placed = condense.layers(dag, local_limit)
    depth = placed.agg(F.max("layer")).first()[0] or 0
    arcs = materialize(dag.join(placed.select(F.col("node").alias("src"), "layer"), "src"))
    total = Growing(dag.sparkSession, "layers")
    for layer in range(1, depth + 1):
        own = arcs.where(F.col("layer") == layer).select("src", "dst")
        if not total.parts:
            total.add(own)
            continue
        below = total.all()
        if immediate:
            total.add(own.union(iterative._compose(unmarked(own, below) if marking else own, below)).distinct())
            continue
        made = Growing(dag.sparkSession, "row-order")
        delta = made.add(own)
        while not delta.isEmpty():
            delta = made.add(iterative._compose(delta, below).distinct().join(made.all(), ["src", "dst"], "left_anti"))
        total.add(made.all())
    return total.all() if total.parts else dag


def _marked_strips(arcs: DataFrame, marking: bool, immediate: bool) -> DataFrame:
    """In-block arcs of all strips at once, a task for each strip: (src, dst, b, kind, place)."""

    def run(table: pa.Table) -> pa.Table:
        src, dst, union, place = kernels.mark_inside(table["src"].to_numpy(), table["dst"].to_numpy(), marking, immediate)
        kind = np.where(union, kernels.INSIDE, kernels.PAIR)
        return pa.table([pa.array(src, pa.int64()), pa.array(dst, pa.int64()), pa.array(np.full(len(src), table["b"][0].as_py()), pa.int32()), pa.array(kind, pa.int32()), pa.array(place, pa.int64())], names=["src", "dst", "b", "kind", "place"])

    return arcs.where("b = c").select("src", "dst", "b").groupBy("b").applyInArrow(run, "src bigint, dst bigint, b int, kind int, place bigint")


def _close(elements: DataFrame, fetched: DataFrame | None, tasks: int | None = None) -> DataFrame:
    """Strips' rows from their elements (src, dst, b, parts, kind, place) and the fetched pairs, a task for each part of the
    columns of each strip, or so many tasks in all."""
    part_of = lambda c, parts: F.pmod(F.xxhash64(c), F.col(parts)).cast("int")
    elements = elements.withColumn("own", part_of("dst", "parts"))
    elements = elements.withColumn("p", F.explode(F.when(F.col("kind") == kernels.PAIR, F.array("own")).otherwise(F.sequence(F.lit(0), F.col("parts") - 1))))

    def run(table: pa.Table, pairs: pa.Table | None = None) -> Iterator[pa.RecordBatch]:
        src, dst, kind, own, place, p = (table[c].to_numpy() for c in ("src", "dst", "kind", "own", "place", "p"))
        empty = np.empty(0, np.int64)
        taken = (pairs["j"].to_numpy(), pairs["x"].to_numpy()) if pairs is not None and len(pairs) else (empty, empty)
        return kernels.close_strip(src, dst, kind, own == p, place, taken)

    def alone(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from run(pa.Table.from_batches(batches))

    elements = elements.select("src", "dst", "kind", "own", "place", "b", "p")
    if fetched is None:
        return (elements.repartition(tasks, "b", "p") if tasks else elements).groupBy("b", "p").applyInArrow(alone, kernels.LISTS).select("src", F.explode("members").alias("dst"))
    pairs = fetched.select(F.col("src").alias("j"), F.col("dst").alias("x"), "strip", part_of("dst", "strip_parts").alias("part"))
    return elements.groupBy("b", "p").cogroup(pairs.groupBy("strip", "part")).applyInArrow(lambda t, f: pa.Table.from_batches(run(t, f), kernels.LISTS_SCHEMA), kernels.LISTS).select("src", F.explode("members").alias("dst"))


def _made(arcs: DataFrame, before: DataFrame) -> int:
    """Pairs that the fetched sets of these arcs' targets hold, as often as arcs lead there."""
    degrees = arcs.where(F.col("kind") == kernels.FETCH).groupBy(F.col("dst").alias("src")).agg(F.count("*").alias("n"))
    return before.select("src").join(degrees, "src").agg(F.sum("n")).first()[0] or 0


def _levels(strips: dict, below: dict[int, set[int]], one_by_one: bool) -> list[list[int]]:
    """Strips that are closed together: each after the strips that it fetches from."""
    if one_by_one:
        return [[b] for b in strips]
    level: dict[int, int] = {}
    for b in strips:
        level[b] = 1 + max((level[c] for c in below.get(b, ())), default=-1)
    return [[b for b in strips if level[b] == k] for k in range(max(level.values()) + 1)]


def blocked_hybrid(dag: DataFrame, blocks: DataFrame, marking: str = "split", immediate: bool = True, buffer_previous: bool = False, strip_rows: int = STRIP_ROWS, strip_arcs: int = STRIP_ARCS, part_bytes: int = PART_BYTES, trace: list[dict] | None = None, distinct: bool = False) -> DataFrame:
    """Closure of an acyclic graph by strips; blocks (node, rank, block) with arcs going to the same or a lower block.

    marking: split (as the strips are read, separately among off-block and in-block arcs), none, or global (on a reduced
    graph, for repeated runs). Strips that fetch nothing from each other are closed in one job. buffer_previous keeps the last strip in executor storage for the next one. Strips of
    more than strip_rows rows or strip_arcs arcs give their last rows to further strips. trace gets, for each strip, its
    arcs inside and outside, how many of either cause a union, and the number of sets fetched. distinct: the arcs are.
    """
    if marking not in ("split", "none", "global"):
        raise GraphError("marking is split, none or global")
    spark = dag.sparkSession
    dag = dag.select("src", "dst") if distinct else dag.select("src", "dst").distinct()
    if marking == "global":
        # the reduced graph has the same closure; arcs that were dropped are in it
        dag = materialize(dag)
        full = blocked_hybrid(dag, blocks, "none", immediate, False, strip_rows, strip_arcs, part_bytes)
        dag = materialize(transitive_reduction(dag, full))
        marking = "none"
    # rows that don't lead to each other need no diagonal: such a strip may have any size, and is split only to be set up as bits
    loose = immediate and trace is None and not buffer_previous
    while True:
        of = lambda end, name: blocks.select(F.col("node").alias(end), F.col("block").cast("int").alias(name))
        sources = dag.select(F.col("src").alias("dst")).distinct().withColumn("more", F.lit(True))
        arcs = materialize(dag.join(of("src", "b"), "src").join(of("dst", "c"), "dst").join(sources, "dst", "left").select("src", "dst", "b", "c", F.isnull("more").alias("last")))
        found = arcs.groupBy("b").agg(F.max("c").alias("c"), F.count_if(F.col("b") == F.col("c")).alias("inside"), F.count_if(F.col("b") > F.col("c")).alias("outside"), F.count_if((F.col("b") > F.col("c")) & ~F.col("last")).alias("further"), F.approx_count_distinct("src").alias("rows"), F.approx_count_distinct(F.when(F.col("b") > F.col("c"), F.col("dst"))).alias("targets")).collect()
        if all(r["inside"] + r["outside"] <= strip_arcs and r["rows"] <= strip_rows or r["rows"] == 1 or loose and not r["inside"] for r in found):
            break
        smaller = blocking.smaller_blocks(blocks, dag, int(0.8 * strip_rows) or 1, strip_arcs)
        if smaller is blocks:
            break
        blocks = smaller
    strips = {r["b"]: r for r in sorted(found)}
    if any(r["c"] > b for b, r in strips.items()):
        raise CyclicGraph("an arc goes to a later block")
    if not strips:
        return dag
    closed = Growing(spark, "closure")
    # strips of arcs to nodes without arcs are their own closure
    done = [b for b, r in strips.items() if not r["inside"] and not r["further"]] if trace is None and not buffer_previous else []
    if done:
        flat = spark.createDataFrame([(b,) for b in done], "b int")
        closed.add(arcs.join(F.broadcast(flat), "b").select("src", "dst"))
        if len(done) == len(strips):
            return closed.all()
        arcs = arcs.join(F.broadcast(flat), "b", "left_anti")
        strips = {b: r for b, r in strips.items() if b not in set(done)}
    split = marking == "split"
    folder = fresh_path(spark, "elements")
    fetching = F.lit(True) if trace is not None else ~F.col("last")
    outside = arcs.where("b > c").select("src", "dst", "b", F.when(fetching, kernels.FETCH).otherwise(kernels.PAIR).alias("kind"), F.lit(0).cast("bigint").alias("place"))
    elements = _marked_strips(arcs, split, immediate).unionByName(outside) if any(r["inside"] for r in strips.values()) else outside
    outer = [b for b, r in strips.items() if r["further"]]
    one_by_one = buffer_previous or not immediate or len(outer) > MOST_OUTER
    below: dict[int, set[int]] = {}
    if outer and not one_by_one:
        for b, c in arcs.where("b > c and not last").select("b", "c").distinct().collect():
            if c in strips:
                below.setdefault(b, set()).add(c)
    levels = _levels(strips, below, one_by_one)
    dealt, columns, seen, subs = [], {}, 0, {}
    for k, group in enumerate(levels):
        seen += sum(strips[b]["rows"] + strips[b]["targets"] for b in group)
        # independent strips keep all cores busy without many parts
        room = 8 * part_bytes * min(MOST_ROOM, len(group))
        for b in group:
            own = strips[b]["rows"] + strips[b]["targets"]
            columns[b] = seen if one_by_one else min(seen, own + sum(columns[c] for c in below.get(b, ())))
            subs[b] = max(1, -(-strips[b]["rows"] // strip_rows), -(-strips[b]["outside"] // strip_arcs)) if loose and not strips[b]["inside"] else 1
            sets = max(-(-strips[b]["rows"] // subs[b]), min(strips[b]["targets"], -(-strips[b]["outside"] // subs[b])))
            dealt.append((b, k, max(1, -(-sets * columns[b] // room))))
    spread = {b: parts for b, _, parts in dealt}
    elements = elements.join(F.broadcast(spark.createDataFrame(dealt, "b int, level int, parts int")), "b")
    elements.repartition("b").write.partitionBy("level").parquet(folder)
    held: DataFrame | None = None
    for level, group in enumerate(levels):
        outside = sum(strips[b]["outside"] for b in group)
        own = spark.read.schema("b int, src bigint, dst bigint, kind int, place bigint, parts int").parquet(f"{folder}/level={level}")
        fetched = None
        if outside and closed.parts:
            before = closed.all() if held is None else held if len(closed.parts) == 1 else spark.read.schema(PAIRS).parquet(*closed.parts[:-1]).unionByName(held)
            off, rest = own.where(F.col("kind") == kernels.FETCH), own.where(F.col("kind") != kernels.FETCH)
            if not immediate:
                more = off.select("src", "dst")
                only = off.select("b", "parts").limit(1)
                off = more.union(iterative._compose(more, before)).distinct().crossJoin(only).select("b", "src", "dst", F.lit(kernels.FETCH).alias("kind"), F.lit(0).cast("bigint").alias("place"), "parts")
            elif split:
                gone = marked(off, before).distinct().withColumn("gone", F.lit(True))
                off = off.join(gone, ["src", "dst"], "left").select("b", "src", "dst", F.when(F.col("gone"), kernels.PAIR).otherwise(F.col("kind")).alias("kind"), "place", "parts")
            own = rest.unionByName(off)
            if loose and not any(strips[b]["inside"] for b in group):
                off = materialize(off)
                if _made(off, before) <= PAIR_COST * sum(strips[b]["outside"] * spread[b] for b in group):
                    union = iterative._compose(off.where(F.col("kind") == kernels.FETCH), before)
                    closed.add(rest.unionByName(off).select("src", "dst").union(union).distinct())
                    continue
                own = rest.unionByName(off)
            if any(subs[b] > 1 for b in group):
                several = F.broadcast(spark.createDataFrame([(b, subs[b]) for b in group], "b int, subs int"))
                most = max(subs.values())
                split_up = lambda df: df.join(several, "b").withColumn("b", F.col("b").cast("bigint") * most + F.pmod(F.xxhash64("src"), F.col("subs"))).drop("subs")  # noqa: E731, B023
                off, own = split_up(off), split_up(own)
            if trace is not None:
                own = materialize(own)
            targets = (own if trace is not None else off).where(F.col("kind") == kernels.FETCH).select(F.col("dst").alias("src"), F.col("b").alias("strip"), F.col("parts").alias("strip_parts")).distinct()
            # their number is bounded by the arcs of a strip, but for a single row of more
            small = outside <= strip_arcs and immediate
            fetched = before.join(F.broadcast(targets) if small else targets, "src")
        if trace is not None:
            tally = {(r["b"], r["kind"]): (r["n"], r["sets"]) for r in own.groupBy("b", "kind").agg(F.count("*").alias("n"), F.count_distinct("dst").alias("sets")).collect()}
            for b in group:
                trace.append({"block": b, "inside": strips[b]["inside"], "outside": strips[b]["outside"], "unions_inside": tally.get((b, kernels.INSIDE), (0, 0))[0], "unions_outside": tally.get((b, kernels.FETCH), (0, 0))[0], "fetched": tally.get((b, kernels.FETCH), (0, 0))[1]})
        done = closed.add(_close(own, fetched))
        if held is not None:
            held.unpersist()
        held = done.persist() if buffer_previous else None
    return closed.all()


def _dealt(edges: DataFrame, local_limit: int, flat_limit: int) -> DataFrame:
    """Arcs (src, dst, kind, bin) of the graph's pieces, see kernels.deal_pieces; in one task up to flat_limit arcs."""
    rows, whole, strip = math.isqrt(8 * PART_BYTES), (WHOLE_ROWS, local_limit), (STRIP_ROWS, STRIP_ARCS)
    if edges.count() <= flat_limit:

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            read = [[b.column(k).to_numpy() for k in (0, 1)] for b in batches]
            if not read:
                return
            src, dst = (np.concatenate([r[k] for r in read]) for k in (0, 1))
            kind, place = kernels.deal_pieces(src, dst, rows, whole, strip)
            for at in range(0, len(src), kernels.BATCH_ROWS):
                part = slice(at, at + kernels.BATCH_ROWS)
                yield pa.record_batch([pa.array(src[part], pa.int64()), pa.array(dst[part], pa.int64()), pa.array(kind[part], pa.int32()), pa.array(place[part], pa.int64())], names=["src", "dst", "kind", "bin"])

        return materialize(edges.repartition(1).mapInArrow(run, "src bigint, dst bigint, kind int, bin bigint"))
    of = condense.pieces(edges, flat_limit)
    arcs = materialize(edges.join(of.withColumnRenamed("node", "src"), "src").select("src", "dst", "piece"))
    counted = arcs.groupBy("piece").agg(F.count("*").alias("n"), F.count_if(F.col("src") <= F.col("dst")).alias("up"), F.count_if(F.col("src") >= F.col("dst")).alias("down"))
    kind = F.when((F.col("rows") <= whole[0]) & (F.col("n") <= whole[1]), kernels.WHOLE).when(((F.col("up") == 0) | (F.col("down") == 0)) & (F.col("rows") <= strip[0]) & (F.col("n") <= strip[1]), kernels.STRIP).otherwise(kernels.REST)
    load = F.greatest(F.col("rows") / rows, F.col("n") / whole[1])
    sizes = materialize(of.groupBy("piece").agg(F.count("*").alias("rows")).join(counted, "piece").select("piece", kind.alias("kind"), load.alias("load")))
    few = (F.col("kind") == kernels.WHOLE) & (F.col("load") <= 0.25)
    bins = max(1, math.ceil(sizes.where(few).agg(F.sum("load")).first()[0] or 0))
    # bins of several pieces have numbers of their own; others are named by the piece
    placed = sizes.select("piece", F.when(few, F.col("kind") - 3).otherwise(F.col("kind")).alias("kind"), F.when(few, F.pmod(F.xxhash64("piece"), F.lit(bins))).otherwise(F.col("piece")).alias("bin"))
    return materialize(arcs.join(placed, "piece").select("src", "dst", "kind", "bin"))


def _close_pieces(edges: DataFrame, local_limit: int, flat_limit: int) -> tuple[list[DataFrame], DataFrame | None]:
    """Closures of the graph's pieces that no arc joins, and the arcs of those that need strips or rounds of their own.

    Small pieces are numbered, marked and closed in one task, many together; a larger one that its numbers sort is one
    strip, marked in one task and closed by parts of its columns. The pairs are made as they are read."""
    spark = edges.sparkSession
    arcs = _dealt(edges, local_limit, flat_limit)
    kinds = {r["kind"]: r["parts"] for r in arcs.groupBy("kind").agg(F.count_distinct("bin").alias("parts")).collect()}
    tasks = 4 * spark.sparkContext.defaultParallelism
    out = []

    def whole(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches)
        yield from kernels.close_whole(table["src"].to_numpy(), table["dst"].to_numpy())

    small = sum(n for k, n in kinds.items() if k not in (kernels.STRIP, kernels.REST))
    if small:
        part = arcs.where(~F.col("kind").isin(kernels.STRIP, kernels.REST))
        out.append(part.repartition(min(small, 2 * tasks), "kind", "bin").groupBy("kind", "bin").applyInArrow(whole, kernels.LISTS).select("src", F.explode("members").alias("dst")))
    if kinds.get(kernels.STRIP):

        few = 8 * PART_BYTES

        def mark(table: pa.Table) -> pa.Table:
            sets: list = []
            src, dst, union, place = kernels.mark_inside(table["src"].to_numpy(), table["dst"].to_numpy(), True, True, sets)
            kind, parts = kernels.INSIDE, -(-len(np.unique(src)) * len(np.unique(dst)) // (16 * PART_BYTES))
            if sum(s.bit_count() for s in sets[1]) <= few:
                src, dst = kernels.pairs_of(*sets)
                kind, place = kernels.PAIR, np.zeros(len(src), np.int64)
            else:
                src, dst, place = src[union], dst[union], place[union]  # what is marked comes with another target's set
            many = lambda x, t: pa.array(np.full(len(src), x), t)
            return pa.table([pa.array(src, pa.int64()), pa.array(dst, pa.int64()), many(table["bin"][0].as_py(), pa.int64()), many(kind, pa.int32()), pa.array(place, pa.int64()), many(parts, pa.int32())], names=["src", "dst", "b", "kind", "place", "parts"])

        part = arcs.where(F.col("kind") == kernels.STRIP)
        marks = materialize(part.repartition(min(tasks, 4 * kinds[kernels.STRIP]), "bin").groupBy("bin").applyInArrow(mark, "src bigint, dst bigint, b bigint, kind int, place bigint, parts int"))
        # a strip whose closure is small is closed already as it is marked: its elements are the pairs
        out.append(marks.where(F.col("kind") == kernels.PAIR).select("src", "dst"))
        if not (large := marks.where(F.col("kind") == kernels.INSIDE)).isEmpty():
            out.append(_close(large, None, 4 * tasks))
    return out, arcs.where(F.col("kind") == kernels.REST).select("src", "dst") if kernels.REST in kinds else None


def hybrid_closure(edges: DataFrame, strips: int | None = None, marking: str = "split", order: str = "layer", memory: int | None = None, load_fraction: float = 0.1, reflexive: bool = False, lazy: bool = False, local_limit: int = kernels.LOCAL_LIMIT, general: bool = False, **options) -> DataFrame:
    """Closure of any graph: condense, number topologically, close by strips, expand components.

    strips: number of strips of equally many components (STRIPS where it is not given, and more where they would be too
    large; one or more for each piece of a graph beyond local_limit), unless memory asks for blocks cut by load. order: layer, dfs or id, see condense.first_pass(). lazy leaves
    the closure over components (src, dst as component ids) for later expansion. general: without a look for pieces that
    close alone, or few layers.
    """
    edges = materialize(edges.select("src", "dst").distinct())
    blocks = None
    large = order == "layer" and edges.count() > local_limit
    if large and not general and strips is None and memory is None and marking == "split" and not lazy and not options:
        # beyond what one task sorts into pieces, pieces cost more rounds than few layers
        layered = condense.peeled(edges, local_limit) if edges.count() > kernels.FLAT_LIMIT else None
        found, rest = _close_pieces(edges, local_limit, kernels.FLAT_LIMIT) if layered is None else ([], edges)
        if rest is not None:
            layered = condense.peeled(rest, local_limit) if layered is None else layered
            found.append(hybrid_closure(rest, local_limit=local_limit, general=True) if layered is None else blocked_hybrid(rest, layered, distinct=True))
        if reflexive:
            own = nodes_of(edges)
            found = [df.where("src != dst") for df in found] + [own.select(F.col("node").alias("src"), F.col("node").alias("dst"))]
        return functools.reduce(DataFrame.unionByName, found)
    if large:
        # blocks of several pieces are as small as bit sets of one part
        placed, blocks = condense.first_pass_by_pieces(edges, local_limit, math.isqrt(8 * PART_BYTES))
        blocks = blocks if strips is None and memory is None else None
    else:
        placed = condense.first_pass(edges, order, local_limit, written=True)
    most, largest, cyclic = placed.agg(F.max("rank"), F.max("comp_size"), F.max("cyclic")).first()
    if largest is not None and largest > 1:
        dag = materialize(condense.condense(edges, placed))
    else:
        dag = edges.where("src != dst")
    total = None if cyclic and not lazy and dag.isEmpty() else dag
    if most and total is not None:
        ranks = placed.where("node = comp").select("node", "rank")
        if blocks is None:
            blocks = materialize(blocking.dynamic_blocks(ranks, dag, memory, load_fraction)) if memory else blocking.fixed_blocks(ranks, max(1, -(-most // (strips or STRIPS))))
        total = blocked_hybrid(dag, blocks, marking=marking, distinct=True, **options)
    if cyclic and not lazy:
        total = condense.expand_components(total, placed)
    if reflexive:
        total = total.union(nodes_of(edges).select(F.col("node").alias("src"), F.col("node").alias("dst"))).distinct()
    return total
