"""The matrix-based baselines: column order, rows in two passes, strips of rows or columns, squares."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from reachlab.operators import condense, hybrid, iterative, kernels
from reachlab.operators.relation import nodes_of, numbered, reversed_edges
from reachlab.plans import blocking
from reachlab.schemas import PAIRS, GraphError, TooLarge
from reachlab.session import Growing, materialize

#: Nodes up to which order-bound kernels run; they visit every element of the matrix.
ELEMENT_LIMIT = 3_000


def pivot_closure(edges: DataFrame, width: int = 64, limit: int = 1_000_000) -> DataFrame:
    """Column order, a strip of pivot columns at a time: the strip's own square is closed, then every row with an element
    in the strip gains what the strip's rows reach. With width 1 these are the steps of the element-wise algorithm."""
    edges = materialize(edges.select("src", "dst").distinct())
    places = materialize(numbered(nodes_of(edges), "node"))
    n = places.count()
    if n > limit:
        raise TooLarge(f"{n} nodes would take {-(-n // width)} rounds")
    strip = F.floor((F.col("rank") - 1) / width)
    rows = edges.join(places.select(F.col("node").alias("src"), strip.alias("s")), "src").join(places.select(F.col("node").alias("dst"), strip.alias("d")), "dst")
    grown = Growing(edges.sparkSession, "pivots")
    grown.add(rows.select("src", "dst", F.col("s").cast("bigint").alias("s"), F.col("d").cast("bigint").alias("d")))
    for k in range(-(-n // width)):
        total = grown.all()
        pivot = total.where((F.col("s") == k) & (F.col("d") == k)).select("src", "dst")
        own = kernels.close_in_one_task(pivot, None) if width * width <= kernels.LOCAL_LIMIT else iterative.logarithmic_closure(pivot)
        own = materialize(own)
        into = total.where(F.col("d") == k).select("src", "s", F.col("dst").alias("mid"))
        into = into.union(into.join(own.select(F.col("src").alias("mid"), F.col("dst").alias("to")), "mid").select("src", "s", F.col("to").alias("mid"))).distinct()
        out = total.where(F.col("s") == k).select(F.col("src").alias("mid"), "dst", "d")
        reached = into.join(out, "mid").select("src", "dst", "s", "d")
        inside = into.select("src", F.col("mid").alias("dst"), "s", F.lit(k).cast("bigint").alias("d"))
        _gain(grown, reached.unionByName(inside), F.lit(True))
    return grown.all().select("src", "dst")


def _gain(grown: Growing, made: DataFrame, among: Column) -> None:
    """Adds the rows of made that are new; among: where in the relation they may be already."""
    grown.add(made.distinct().join(grown.all().where(among).select("src", "dst"), ["src", "dst"], "left_anti"))


def _sorted_strips(edges: DataFrame, rows: int) -> tuple[DataFrame, DataFrame, DataFrame]:
    edges = materialize(edges.select("src", "dst").distinct())
    comps = condense.first_pass(edges)
    dag = materialize(condense.condense(edges, comps))
    return comps, dag, materialize(blocking.fixed_blocks(comps.where("node = comp"), rows))


def blocked_row_sorted(edges: DataFrame, rows: int = 64) -> DataFrame:
    """Strips of rows of the sorted graph in one pass. New elements lie behind the cursor, so only original arcs cause
    unions, all of them: the strip loop without marking."""
    comps, dag, blocks = _sorted_strips(edges, rows)
    total = hybrid.blocked_hybrid(dag, blocks, marking="none")
    return condense.expand_components(total, comps)


def blocked_column(edges: DataFrame, columns: int = 64) -> DataFrame:
    """Strips of columns: strips of rows of the reversed graph."""
    return reversed_edges(blocked_row_sorted(reversed_edges(edges), columns)).select("src", "dst")


def in_element_order(edges: DataFrame, kind: str, strip: int = 64, fallback: bool = False) -> DataFrame:
    """Elements of the matrix processed one by one in a given order (see kernels.element_order), in one task.

    Beyond ELEMENT_LIMIT nodes refused, or with fallback replaced by the set-oriented algorithm with the same result.
    """
    if kind not in ("column", "two_pass", "blocked_row", "blocked_column"):
        raise GraphError(f"no such order: {kind}")
    n = nodes_of(edges).limit(ELEMENT_LIMIT + 1).count()
    if n > ELEMENT_LIMIT:
        if not fallback:
            raise TooLarge(f"more than {ELEMENT_LIMIT} nodes for an element-wise order")
        return pivot_closure(edges) if kind == "column" else blocked_column(edges, strip) if kind == "blocked_column" else blocked_row_sorted(edges, strip)

    def run(ids, succ):
        if kind == "column":
            return kernels.pairs_table(ids, kernels.column_order(succ))
        if kind == "two_pass":
            return kernels.pairs_table(ids, kernels.two_pass_rows(succ))
        return kernels.pairs_table(ids, kernels.in_order(succ, kernels.element_order(len(ids), kind, strip)))

    return kernels.in_one_task(edges, run, "src bigint, dst bigint", None)


def in_given_order(edges: DataFrame, order: DataFrame) -> DataFrame:
    """Closure by a caller's own processing order (pos, i, j) over the nodes' ids, which must be a member of the family:
    all elements, without violations (see order_violations). In one task, up to ELEMENT_LIMIT nodes."""
    n = nodes_of(edges).limit(ELEMENT_LIMIT + 1).count()
    if n > ELEMENT_LIMIT:
        raise TooLarge(f"more than {ELEMENT_LIMIT} nodes for an element-wise order")
    order = order.where("i != j")
    if not order_violations(order).where("k != j").isEmpty():
        raise GraphError("an element comes before one that it needs, or after one that needs it")
    rows = edges.select(F.lit(None).cast("bigint").alias("pos"), F.col("src").cast("bigint").alias("i"), F.col("dst").cast("bigint").alias("j"))
    rows = rows.unionByName(order.select(F.col("pos").cast("bigint").alias("pos"), F.col("i").cast("bigint").alias("i"), F.col("j").cast("bigint").alias("j")))

    def run(table: pa.Table) -> pa.Table:
        arc = np.asarray(table["pos"].is_null().combine_chunks(), dtype=bool)
        i, j = table["i"].to_numpy(), table["j"].to_numpy()
        ids, succ = kernels.indexed(i[arc], j[arc])
        known = ~arc & np.isin(i, ids) & np.isin(j, ids)
        at = np.argsort(table["pos"].to_pandas().to_numpy()[known], kind="stable")
        places = np.searchsorted(ids, i[known])[at].tolist(), np.searchsorted(ids, j[known])[at].tolist()
        if len(places[0]) != len(ids) * (len(ids) - 1):
            raise GraphError("the order leaves elements out")
        return kernels.pairs_table(ids, kernels.in_order(succ, list(zip(*places, strict=True))))

    return rows.groupBy().applyInArrow(run, PAIRS)


def order_violations(order: DataFrame) -> DataFrame:
    """order: (pos, i, j), the place of each element in a processing order. Rows (rule, i, j, k): element (i, k) or (j, k)
    comes before (i, j) although k > j, or after it although k < j. An order without rows gives the closure of any graph."""
    one = order.select("pos", "i", "j")
    row = order.select(F.col("pos").alias("p"), F.col("i").alias("i2"), F.col("j").alias("k"))
    rule1 = one.join(row, (F.col("i") == F.col("i2")) & (F.col("k") != F.col("j")) & ((F.col("p") < F.col("pos")) != (F.col("k") < F.col("j")))).select(F.lit(1).alias("rule"), "i", "j", "k")
    other = order.select(F.col("pos").alias("p"), F.col("i").alias("j2"), F.col("j").alias("k"))
    rule2 = one.join(other, (F.col("j") == F.col("j2")) & (F.col("i") != F.col("j")) & (F.col("k") != F.col("j")) & ((F.col("p") < F.col("pos")) != (F.col("k") < F.col("j")))).select(F.lit(2).alias("rule"), "i", "j", "k")
    return rule1.unionByName(rule2)


def grid_block(memory: int) -> int:
    """The largest b with two squares and two lines of side b in memory: 2b^2 + 2b."""
    b = 0
    while 2 * (b + 1) ** 2 + 2 * (b + 1) <= memory:
        b += 1
    return b


def grid_block_of(memory: Column) -> Column:
    """grid_block() of a column: (2b + 1)^2 is 2 * memory + 1 at most, exact below 2^51."""
    return F.floor((F.sqrt(2 * memory + 1) - 1) / 2).cast("bigint")


def grid_closure(edges: DataFrame, side: int, streamed: bool = False, triangular: bool = False) -> DataFrame:
    """Closure by squares: for each pivot square, close it reflexively; then every square gains left x pivot x right.

    streamed keeps left x pivot and then multiplies by the right squares. triangular sorts the graph first and leaves out
    squares above the diagonal; for acyclic graphs. The loops over squares are one job for each pivot.
    """
    edges = materialize(edges.select("src", "dst").distinct())
    if triangular:
        places = condense.topo_rank(edges)
    else:
        places = numbered(nodes_of(edges), "node")
    places = materialize(places.select("node", F.floor((F.col("rank") - 1) / side).alias("b")))
    f = (places.agg(F.max("b")).first()[0] or 0) + 1
    grown = Growing(edges.sparkSession, "squares")
    grown.add(edges.join(places.select(F.col("node").alias("src"), F.col("b").alias("bi")), "src").join(places.select(F.col("node").alias("dst"), F.col("b").alias("bj")), "dst").select("src", "dst", F.col("bi").cast("bigint").alias("bi"), F.col("bj").cast("bigint").alias("bj")))
    for k in range(f):
        total = grown.all()
        pivot = total.where((F.col("bi") == k) & (F.col("bj") == k)).select("src", "dst")
        star = kernels.close_in_one_task(pivot, None) if side * side <= kernels.LOCAL_LIMIT else iterative.logarithmic_closure(pivot)
        here = places.where(F.col("b") == k)
        star = materialize(star.union(here.select(F.col("node").alias("src"), F.col("node").alias("dst"))).distinct())
        left = total.where((F.col("bj") == k) & ((F.col("bi") >= k) if triangular else F.lit(True))).select("src", "bi", F.col("dst").alias("u"))
        right = total.where((F.col("bi") == k) & ((F.col("bj") <= k) if triangular else F.lit(True))).select(F.col("src").alias("v"), "dst", "bj")
        step = left.join(star.select(F.col("src").alias("u"), F.col("dst").alias("v")), "u").select("src", "bi", "v").distinct()
        step = materialize(step) if streamed else step
        made = step.join(right, "v").select("src", "dst", "bi", "bj")
        inner = star.where("src != dst").select("src", "dst", F.lit(k).cast("bigint").alias("bi"), F.lit(k).cast("bigint").alias("bj"))
        # a sorted graph's squares change only in rows from the pivot on and columns up to it
        _gain(grown, made.unionByName(inner), (F.col("bi") >= k) & (F.col("bj") <= k) if triangular else F.lit(True))
    # reflexive elements of pivots were never stored: an element (v, v) that is there lies on a cycle
    return grown.all().select("src", "dst")


def reverse_topological_closure(edges: DataFrame) -> DataFrame:
    """Graph-based: condensation, then nodes in reverse topological order take over their immediate successors' sets."""
    edges = materialize(edges.select("src", "dst").distinct())
    comps = condense.scc(edges)
    dag = materialize(condense.condense(edges, comps))
    total = hybrid.basic_hybrid(dag, marking=False) if not dag.isEmpty() else dag
    return condense.expand_components(total, comps)


def depth_first_closure(edges: DataFrame, fallback: bool = False) -> DataFrame:
    """Graph-based: components and sets grow together in a single depth-first walk, in one task below the limit; beyond
    it refused, or with fallback replaced by the reverse topological algorithm, which has the same result."""
    if fallback and edges.limit(kernels.LOCAL_LIMIT + 1).count() > kernels.LOCAL_LIMIT:
        return reverse_topological_closure(edges)
    return kernels.in_one_task(edges, lambda ids, succ: kernels.pairs_table(ids, kernels.depth_first_closure(succ)), "src bigint, dst bigint")
