"""First pass: strongly connected components, condensation, topological layers and numbers, and the way back."""

from __future__ import annotations

import functools
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachlab.operators import kernels
from reachlab.operators.relation import nodes_of, numbered, reversed_edges
from reachlab.schemas import COMPS, CyclicGraph, TooLarge
from reachlab.session import materialize


#: Sources of a cyclic component whose pairs are made in one task.
RANGE = 1_024
#: Layers up to which a graph beyond one walk is numbered by peeling them; each has to take one arc in so many of what is left.
MOST_LAYERS, LEAST_SHARE = 64, 16
PLACED = f"{COMPS}, layer int, rank bigint"


def first_pass(edges: DataFrame, order: str = "layer", local_limit: int = kernels.LOCAL_LIMIT, written: bool = False) -> DataFrame:
    """(node, comp, comp_size, cyclic, layer, rank): components, and layer and number of each in the condensation, whose
    arcs go from higher to lower numbers. Below the limit all of it is one walk in one task. order: layer, id (only
    checked: components' ids are such an order already), or dfs, the order in which a walk leaves them, below the limit.
    written: the arcs are distinct and written down already."""
    edges = edges if written else materialize(edges.select("src", "dst").distinct())
    if order != "id" and edges.limit(local_limit + 1).count() <= local_limit:
        return materialize(kernels.in_one_task(edges, lambda ids, succ: kernels.first_pass(ids, succ, order), PLACED, None))
    comps = scc(edges, local_limit)
    dag = materialize(condense(edges, comps))
    alone = comps.select(F.col("comp").alias("node")).distinct().join(nodes_of(dag), "node", "left_anti")
    ranks = topo_rank(dag, order, local_limit, alone)
    return materialize(comps.join(ranks.withColumnRenamed("node", "comp"), "comp").select("node", "comp", "comp_size", "cyclic", F.col("layer").cast("int"), "rank"))


def pieces(edges: DataFrame, flat_limit: int = kernels.FLAT_LIMIT) -> DataFrame:
    """(node, piece): weakly connected pieces, by their smallest members. Nodes hook to their least neighbour and paths are
    halved, until the arcs between pieces are few enough for one task."""
    every, found = nodes_of(edges), None
    arcs = materialize(edges.where("src != dst").select(F.least("src", "dst").alias("a"), F.greatest("src", "dst").alias("b")).distinct())
    while arcs.limit(flat_limit + 1).count() > flat_limit:
        least = arcs.groupBy(F.col("b").alias("node")).agg(F.min("a").alias("piece"))
        hooks = materialize(arcs.select(F.col("a").alias("node")).union(arcs.select("b")).distinct().join(least, "node", "left").select("node", F.coalesce("piece", "node").alias("piece")))
        while True:
            above = hooks.select(F.col("node").alias("piece"), F.col("piece").alias("next"))
            moved = materialize(hooks.join(above, "piece").select("node", F.col("next").alias("piece"), (F.col("next") != F.col("piece")).alias("moved")))
            hooks = moved.select("node", "piece")
            if moved.where("moved").isEmpty():
                break
        one, two = hooks.select(F.col("node").alias("a"), F.col("piece").alias("x")), hooks.select(F.col("node").alias("b"), F.col("piece").alias("y"))
        arcs = materialize(arcs.join(one, "a").join(two, "b").where("x != y").select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct())
        found = hooks if found is None else materialize(_through(found, hooks))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        read = [[b.column(k).to_numpy() for k in (0, 1)] for b in batches]
        a, b = (np.concatenate([np.empty(0, np.int64), *(r[k] for r in read)]) for k in (0, 1))
        node, piece = kernels.weak_pieces(a, b)
        yield from pa.table({"node": pa.array(node, pa.int64()), "piece": pa.array(piece, pa.int64())}).to_batches(max_chunksize=kernels.BATCH_ROWS)

    last = materialize(arcs.repartition(1).mapInArrow(run, "node bigint, piece bigint"))
    found = last if found is None else _through(found, last)
    return materialize(every.join(found, "node", "left").select("node", F.coalesce("piece", "node").alias("piece")))


def _through(found: DataFrame, later: DataFrame) -> DataFrame:
    return found.join(later.select(F.col("node").alias("piece"), F.col("piece").alias("next")), "piece", "left").select("node", F.coalesce("next", "piece").alias("piece"))


def first_pass_by_pieces(edges: DataFrame, local_limit: int, rows: int, flat_limit: int = kernels.FLAT_LIMIT) -> tuple[DataFrame, DataFrame]:
    """first_pass() of a graph of any size, and blocks (node, rank, block) that no arc leaves.

    Pieces that are not connected are numbered one after the other. Those of up to local_limit arcs are walked, many
    together in a task where they are small, else alone; a block of several holds about `rows` rows. A larger piece whose
    arcs all lead to smaller numbers, or all to larger ones, is sorted by them (no layers then); what is left is trimmed,
    colored and peeled as a whole."""
    spark = edges.sparkSession
    of = pieces(edges, flat_limit)
    arcs = materialize(edges.join(of.withColumnRenamed("node", "src"), "src").select("src", "dst", "piece"))
    counted = arcs.groupBy("piece").agg(F.count("*").alias("n"), F.count_if(F.col("src") <= F.col("dst")).alias("up"), F.count_if(F.col("src") >= F.col("dst")).alias("down"))
    sizes = materialize(of.groupBy("piece").agg(F.count("*").alias("rows")).join(counted, "piece"))
    alone = (F.col("rows") > rows // 4) | (F.col("n") > local_limit)
    named, block = [], 0
    kinds = {"walk": [], "sorted": [], "rest": []}
    for r in sizes.where(alone).orderBy(F.desc("rows"), "piece").collect():
        kind = "walk" if r["n"] <= local_limit else "sorted" if not r["up"] or not r["down"] else "rest"
        kinds[kind].append(r)
    load = [0, 0]
    for r in kinds["walk"]:
        if load[0] and (load[0] + r["rows"] > rows or load[1] + r["n"] > local_limit):
            block, load = block + 1, [0, 0]
        load = [load[0] + r["rows"], load[1] + r["n"]]
        named.append((r["piece"], block, "walk", 1))
    block += 1
    for r in kinds["sorted"]:
        named.append((r["piece"], block, "sorted", -1 if r["up"] else 1))
        block += 1
    named += [(r["piece"], block, "rest", 1) for r in kinds["rest"]]
    block += 1
    few = sizes.where(~alone).agg(F.coalesce(F.sum("rows"), F.lit(0)), F.coalesce(F.sum("n"), F.lit(0))).first()
    bins = max(1, -(-few[0] // rows), -(-2 * few[1] // local_limit))
    names = spark.createDataFrame(named, "piece bigint, known int, kind string, sign int")
    dealt = lambda df: df.join(F.broadcast(names), "piece", "left").withColumn("block", F.coalesce("known", F.pmod(F.xxhash64("piece"), F.lit(bins)).cast("int") + block))

    def walk(table: pa.Table) -> pa.Table:
        found = kernels.first_pass(*kernels.indexed(table["src"].to_numpy(), table["dst"].to_numpy()), "layer")
        return found.append_column("block", pa.array(np.full(len(found), table["block"][0].as_py()), pa.int32()))

    parts = dealt(arcs)
    placed = parts.where("kind = 'walk' or kind is null").select("src", "dst", "block").groupBy("block").applyInArrow(walk, f"{PLACED}, block int").withColumn("g", F.col("block"))
    if kinds["sorted"]:
        keys = dealt(of).where("kind = 'sorted'").select("node", "block", (F.col("node") * F.col("sign")).alias("key"))
        placed = placed.unionByName(numbered(keys, "block", "key").select("node", F.col("node").alias("comp"), F.lit(1).cast("bigint").alias("comp_size"), F.lit(False).alias("cyclic"), F.lit(None).cast("int").alias("layer"), "rank", "block", F.lit(-1).alias("g")))
    if kinds["rest"]:
        rest = materialize(parts.where("kind = 'rest'").select("src", "dst"))
        comps = scc(rest, local_limit)
        dag = materialize(condense(rest, comps))
        single = comps.select(F.col("comp").alias("node")).distinct().join(nodes_of(dag), "node", "left_anti")
        ranks = topo_rank(dag, "layer", local_limit, single)
        placed = placed.unionByName(comps.join(ranks.withColumnRenamed("node", "comp"), "comp").select("node", "comp", "comp_size", "cyclic", F.col("layer").cast("int"), "rank", F.lit(block - 1).alias("block"), F.lit(-2).alias("g")))
    placed = materialize(placed)
    bases, total = [], 0
    for g, n in sorted(placed.groupBy("g").agg(F.max("rank")).collect()):
        bases.append((g, total))
        total += n
    placed = materialize(placed.join(F.broadcast(spark.createDataFrame(bases, "g int, base bigint")), "g").withColumn("rank", F.col("rank") + F.col("base")).drop("g", "base"))
    return placed.drop("block"), placed.where("node = comp").select("node", "rank", "block")


def peeled(edges: DataFrame, local_limit: int = kernels.LOCAL_LIMIT) -> DataFrame | None:
    """(node, rank, block) of an acyclic graph of few layers, a block for each layer; None if there is a cycle or layers are
    many: a round of peeling has to take one arc in LEAST_SHARE, and what is left below the limit is walked in one task."""
    left = edges.select("src", "dst")
    every, alive, k = nodes_of(left), [], 0
    before = left.count()
    while before > local_limit:
        sources = materialize(left.select(F.col("src").alias("node")).distinct())
        alive.append(sources)
        left = materialize(left.join(sources.withColumnRenamed("node", "dst"), "dst", "left_semi").select("src", "dst"))
        after, k = left.count(), k + 1
        if before - after < before / LEAST_SHARE:
            return None
        before = after
    # a node is as high as the rounds it was a source in; what the last walk finds lies above all of them
    if before:
        last = materialize(kernels.in_one_task(left, lambda ids, succ: kernels.first_pass(ids, succ, "layer"), PLACED, None))
        if not last.where("cyclic").isEmpty() or k + last.agg(F.max("layer")).first()[0] > MOST_LAYERS:
            return None
        tops = last.select("node", F.col("layer").alias("top"))
    else:
        tops = every.limit(0).select("node", F.lit(0).alias("top"))
    heights = functools.reduce(DataFrame.unionByName, alive).groupBy("node").agg(F.count("*").alias("n")) if alive else every.limit(0).select("node", F.lit(0).cast("bigint").alias("n"))
    placed = every.join(heights, "node", "left").join(tops, "node", "left").select("node", F.coalesce("n", F.lit(0)).alias("n"), F.coalesce("top", F.lit(0)).alias("top"))
    return numbered(placed.select("node", (F.col("n") + F.col("top")).cast("int").alias("block")), "block", "node")


def _trim(edges: DataFrame) -> DataFrame:
    """Drop arcs at nodes that nothing leads to or that lead nowhere, until less than one in a hundred goes in a round."""
    before = edges.count()
    while before:
        edges = materialize(edges.join(edges.select(F.col("dst").alias("src")).distinct(), "src", "left_semi").select("src", "dst"))
        edges = materialize(edges.join(edges.select(F.col("src").alias("dst")).distinct(), "dst", "left_semi").select("src", "dst"))
        after = edges.count()
        if before - after <= before // 100:
            return edges
        before = after
    return edges


def _spread(edges: DataFrame, start: DataFrame) -> DataFrame:
    """Largest color that reaches each node, from (node, color); rounds with pointer jumping over colors."""
    colors = materialize(start)
    while True:
        near = edges.join(colors.withColumnRenamed("node", "src"), "src").groupBy(F.col("dst").alias("node")).agg(F.max("color").alias("near"))
        far = colors.select(F.col("node").alias("color"), F.col("color").alias("far"))
        moved = materialize(colors.join(near, "node", "left").join(far, "color", "left").select("node", F.greatest("color", F.coalesce("near", "color"), F.coalesce("far", "color")).alias("color"), (F.greatest(F.coalesce("near", "color"), F.coalesce("far", "color")) > F.col("color")).alias("moved")))
        colors = moved.select("node", "color")
        if moved.where("moved").isEmpty():
            return colors


def scc(edges: DataFrame, local_limit: int = kernels.LOCAL_LIMIT) -> DataFrame:
    """(node, comp, comp_size, cyclic): comp is the smallest member; cyclic also for a single node with a self loop.

    Nodes on no cycle are trimmed away; the rest takes the largest number that reaches it as its color, and what reaches
    the node of that number within the color is one component. What remains below the limit is walked in one task.
    """
    edges = materialize(edges.select("src", "dst").distinct())
    every, loops = nodes_of(edges), edges.where("src = dst").select(F.col("src").alias("node"), F.lit(True).alias("loop"))
    rest, found = edges.where("src != dst"), None
    small = rest.limit(local_limit + 1).count() <= local_limit
    rest = rest if small else _trim(rest)
    while not rest.isEmpty():
        if small or rest.limit(local_limit + 1).count() <= local_limit:
            part = materialize(kernels.in_one_task(rest, lambda ids, succ: kernels.first_pass(ids, succ, "dfs"), PLACED, None).select("node", "comp"))
            rest = rest.limit(0)
        else:
            colors = _spread(rest, nodes_of(rest).withColumn("color", F.col("node")))
            colors = materialize(colors)
            same = rest.join(colors.select(F.col("node").alias("src"), F.col("color").alias("c")), "src").join(colors.select(F.col("node").alias("dst"), F.col("color").alias("d")), "dst").where("c = d")
            back = materialize(reversed_edges(same.select("src", "dst")))
            inside = frontier = materialize(colors.where("node = color").select("node", F.col("color").alias("comp")))
            while not frontier.isEmpty():
                frontier = materialize(back.join(frontier.withColumnRenamed("node", "src"), "src").select(F.col("dst").alias("node"), "comp").distinct().join(inside, "node", "left_anti"))
                inside = materialize(inside.unionByName(frontier))
            part = inside
            left = rest.join(part.select(F.col("node").alias("src")), "src", "left_anti")
            rest = _trim(materialize(left.join(part.select(F.col("node").alias("dst")), "dst", "left_anti").select("src", "dst")))
        found = part if found is None else found.unionByName(part)
    comps = every.join(found, "node", "left").select("node", F.coalesce("comp", "node").alias("c")) if found is not None else every.select("node", F.col("node").alias("c"))
    sizes = comps.groupBy("c").agg(F.min("node").alias("comp"), F.count("*").alias("comp_size"))
    return materialize(comps.join(sizes, "c").join(loops, "node", "left").select("node", "comp", "comp_size", ((F.col("comp_size") > 1) | F.coalesce("loop", F.lit(False))).alias("cyclic")))


def condense(edges: DataFrame, comps: DataFrame) -> DataFrame:
    """Distinct arcs between different components."""
    a, b = comps.select(F.col("node").alias("src"), F.col("comp").alias("__a")), comps.select(F.col("node").alias("dst"), F.col("comp").alias("__b"))
    return edges.select("src", "dst").join(a, "src").join(b, "dst").where("__a != __b").select(F.col("__a").alias("src"), F.col("__b").alias("dst")).distinct()


def layers(dag: DataFrame, local_limit: int = kernels.LOCAL_LIMIT) -> DataFrame:
    """(node, layer): 0 for sinks, else one more than the highest successor. Cyclic graphs raise."""
    dag = materialize(dag.select("src", "dst").distinct())
    if dag.limit(local_limit + 1).count() <= local_limit:
        return materialize(kernels.in_one_task(dag, lambda ids, succ: pa.table({"node": pa.array(ids, pa.int64()), "layer": pa.array(kernels.layers_of(succ), pa.int32())}), "node bigint, layer int", None))
    left, out, k = dag, None, 0
    waiting = materialize(nodes_of(dag))
    while not waiting.isEmpty():
        ready = materialize(waiting.join(left.select(F.col("src").alias("node")).distinct(), "node", "left_anti"))
        if ready.isEmpty():
            raise CyclicGraph("layers need an acyclic graph")
        out = ready.withColumn("layer", F.lit(k)) if out is None else out.unionByName(ready.withColumn("layer", F.lit(k)))
        waiting = materialize(waiting.join(ready, "node", "left_anti"))
        left = materialize(left.join(ready.select(F.col("node").alias("dst")), "dst", "left_anti").select("src", "dst"))
        k += 1
    return materialize(out) if out is not None else waiting.withColumn("layer", F.lit(0))


def topo_rank(dag: DataFrame, order: str = "layer", local_limit: int = kernels.LOCAL_LIMIT, alone: DataFrame | None = None) -> DataFrame:
    """(node, layer, rank): 1..n so that every arc goes from a higher to a lower rank. order: layer; dfs, as a depth-first
    walk leaves the nodes (one task, up to local_limit arcs); or id, which only checks that the node ids are such an
    order already. alone: (node) without arcs, which are numbered too."""
    if order == "dfs":
        if dag.limit(local_limit + 1).count() > local_limit:
            raise TooLarge(f"a depth-first order of more than {local_limit} arcs")
        found = first_pass(dag, "dfs", local_limit)
        if not found.where("cyclic").isEmpty():
            raise CyclicGraph("an order needs an acyclic graph")
        return found.select("node", "layer", "rank")
    more = alone.select("node").withColumn("layer", F.lit(0)) if alone is not None else None
    if order == "id":
        if dag.where("src <= dst").limit(1).count():
            raise CyclicGraph("an arc goes from a lower to a higher id")
        found = nodes_of(dag).withColumn("layer", F.lit(None).cast("int"))
        return numbered(found if more is None else found.unionByName(more), "node")
    found = layers(dag, local_limit)
    return numbered(found if more is None else found.unionByName(more), "layer", "node")


def upward_arcs(edges: DataFrame, ranks: DataFrame) -> DataFrame:
    """Arcs that don't go from a higher to a lower rank; none in a lower triangular order."""
    a, b = ranks.select(F.col("node").alias("src"), F.col("rank").alias("a")), ranks.select(F.col("node").alias("dst"), F.col("rank").alias("b"))
    return edges.join(a, "src").join(b, "dst").where("a <= b").select("src", "dst")


def is_lower_triangular(edges: DataFrame, ranks: DataFrame) -> bool:
    return upward_arcs(edges, ranks).isEmpty()


def expand_components(comp_tc: DataFrame | None, comps: DataFrame) -> DataFrame:
    """Pairs of nodes for pairs of components (None: there are none), and all pairs within each cyclic component. A
    component of one node has its number, so only the others are looked up, and nothing is joined where there is none.
    Members travel as arrays, so that a component's many pairs are rows of a loop, not of a join."""
    own = comps.where("cyclic").select("node", "comp", "comp_size")
    if comp_tc is not None and own.isEmpty():
        return comp_tc.select("src", "dst")
    # the pairs of one large component are dealt out by their sources, RANGE of them in a task
    salts = F.ceil(F.col("comp_size") / RANGE).cast("int")
    salted = own.withColumn("salts", salts).withColumn("salt", F.pmod(F.xxhash64("node"), F.col("salts")).cast("int"))
    held = salted.groupBy("comp", "salts", "salt").agg(F.collect_list("node").alias("members"))
    right = held.select("comp", "members", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"))
    tasks = 4 * own.sparkSession.sparkContext.defaultParallelism
    left = salted.select(F.col("node").alias("src"), "comp", "salt").repartition(tasks, "comp", "salt")
    # the sources are looked up and the arrays stream by: a file gets the same members again for source after source, which
    # the usual compression sees, where all members of a source in a row would lie further apart than it looks back
    inside = left.hint("shuffle_hash").join(right, ["comp", "salt"]).select("src", F.explode("members").alias("dst"))
    if comp_tc is None:
        return inside
    several = own.where("comp_size > 1").select("node", "comp")
    a, b = several.select(F.col("node").alias("a"), F.col("comp").alias("src")), held.where("salts > 1 or size(members) > 1").select(F.col("comp").alias("dst"), "members")
    across = comp_tc.select("src", "dst").join(a, "src", "left").join(b, "dst", "left").select(F.coalesce("a", "src").alias("src"), F.explode(F.coalesce("members", F.array("dst"))).alias("dst"))
    return across.unionByName(inside)
