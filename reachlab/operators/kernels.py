"""One-task algorithms on graphs below a size limit, and on order-bound baselines that exist to be measured.

Successor sets are Python integers used as bit sets; node numbers are places in a sorted array.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator, Sequence

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from reachlab.schemas import CyclicGraph, TooLarge

#: Arcs up to which a graph is walked in one task.
LOCAL_LIMIT = 200_000
#: Arcs up to which one task finds weakly connected pieces: two arrays of numbers, no lists.
FLAT_LIMIT = 4_000_000
#: Bytes that the bit sets of one task may take at most, were all pairs in the closure.
SET_BYTES = 256 << 20
#: Rows of the closure leave a task as lists, of so many members at most: rows of single pairs cost the engine far more.
LIST_ROWS = 1 << 16
LISTS, LISTS_SCHEMA = "src bigint, members array<bigint>", pa.schema([("src", pa.int64()), ("members", pa.list_(pa.int64()))])
#: Rows of a record batch that a task gives back.
BATCH_ROWS = 1 << 20


def indexed(src: np.ndarray, dst: np.ndarray) -> tuple[np.ndarray, list[list[int]]]:
    """Sorted node ids and, for each, the places of its distinct successors, ascending."""
    ids = np.unique(np.concatenate([src, dst]))
    a, b = np.divmod(np.unique(np.searchsorted(ids, src) * len(ids) + np.searchsorted(ids, dst)), max(1, len(ids)))
    bounds, b = np.searchsorted(a, np.arange(len(ids) + 1)).tolist(), b.tolist()
    return ids, [b[bounds[k] : bounds[k + 1]] for k in range(len(ids))]


def components(succ: Sequence[Sequence[int]]) -> list[list[int]]:
    """Strongly connected components, each after all that it reaches; depth-first with an explicit stack."""
    n = len(succ)
    seen, low, on_stack = [0] * n, [0] * n, [False] * n
    stack: list[int] = []
    out, clock = [], 0
    for root in range(n):
        if seen[root]:
            continue
        walk = [(root, 0)]
        while walk:
            v, at = walk.pop()
            if not at:
                clock += 1
                seen[v] = low[v] = clock
                stack.append(v)
                on_stack[v] = True
            descended = False
            for k in range(at, len(succ[v])):
                u = succ[v][k]
                if not seen[u]:
                    walk += [(v, k + 1), (u, 0)]
                    descended = True
                    break
                if on_stack[u]:
                    low[v] = min(low[v], seen[u])
            if descended:
                continue
            if low[v] == seen[v]:
                comp = []
                while True:
                    u = stack.pop()
                    on_stack[u] = False
                    comp.append(u)
                    if u == v:
                        break
                out.append(comp)
            if walk:
                p = walk[-1][0]
                low[p] = min(low[p], low[v])
    return out


def closure_sets(succ: Sequence[Sequence[int]]) -> list[int]:
    """Successor sets of any graph: components in reverse topological order, each adding what its arcs lead to."""
    sets = [0] * len(succ)
    for comp in components(succ):
        inside = 0
        for v in comp:
            inside |= 1 << v
        total = 0
        for v in comp:
            for u in succ[v]:
                total |= 1 << u
                if not inside >> u & 1:
                    total |= sets[u]
        for v in comp:
            sets[v] = total
    return sets


def members(bits: int) -> np.ndarray:
    raw = np.frombuffer(bits.to_bytes((bits.bit_length() + 7) // 8 or 1, "little"), np.uint8)
    return np.flatnonzero(np.unpackbits(raw, bitorder="little"))


def pairs_table(ids: np.ndarray, sets: Sequence[int], at: int = 0) -> pa.Table:
    """Pairs of the sets of nodes at, at + 1, ..."""
    found = [members(s) for s in sets]
    sizes = [len(f) for f in found]
    dst = ids[np.concatenate(found)] if found else np.empty(0, np.int64)
    return pa.table({"src": pa.array(np.repeat(ids[at : at + len(sizes)], sizes), pa.int64()), "dst": pa.array(dst, pa.int64())})


def in_one_task(edges: DataFrame, algorithm: Callable[[np.ndarray, list[list[int]]], Iterable[pa.Table] | pa.Table], schema: str, limit: int | None = LOCAL_LIMIT) -> DataFrame:
    """algorithm(ids, successors) on the whole graph in one task, its result in one table or several; refused beyond the limit."""
    if limit is not None and (n := edges.limit(limit + 1).count()) > limit:
        raise TooLarge(f"more than {limit} arcs ({n} counted) for a one-task algorithm")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        read = [[b.column(k).to_numpy(zero_copy_only=False).astype(np.int64) for k in (0, 1)] for b in batches]
        src, dst = (np.concatenate([np.empty(0, np.int64), *(r[k] for r in read)]) for k in (0, 1))
        if not len(src):
            return
        out = algorithm(*indexed(src, dst))
        for table in [out] if isinstance(out, pa.Table) else out:
            yield from table.to_batches(max_chunksize=BATCH_ROWS)

    return edges.select("src", "dst").repartition(1).mapInArrow(run, schema)


def close_in_one_task(edges: DataFrame, limit: int | None = LOCAL_LIMIT, acyclic: bool = False) -> DataFrame:
    """The closure by bit sets. Besides the arcs the sets are bounded: as many nodes as SET_BYTES hold bits for all pairs;
    the pairs leave in pieces, so that a long chain's many pairs are never in one table."""

    def run(ids: np.ndarray, succ: list[list[int]]) -> Iterator[pa.Table]:
        if len(ids) ** 2 // 8 > SET_BYTES:
            raise TooLarge(f"{len(ids)} nodes may have sets of more than {SET_BYTES} bytes")
        if acyclic:
            layers_of(succ)
        sets = closure_sets(succ)
        step = max(1, BATCH_ROWS * 16 // max(1, len(ids)))
        for at in range(0, len(ids), step):
            yield pairs_table(ids, sets[at : at + step], at)

    return in_one_task(edges, run, "src bigint, dst bigint", limit)


def weak_pieces(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(nodes, least node that each is connected with, whatever the arcs' directions); rounds over whole arrays."""
    ids, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    one, two = at[: len(a)], at[len(a) :]
    label = np.arange(len(ids))
    while len(one):
        np.minimum.at(label, np.maximum(one, two), np.minimum(one, two))
        while not np.array_equal(above := label[label], label):
            label = above
        one, two = label[one], label[two]
        apart = one != two
        one, two = one[apart], two[apart]
    return ids, ids[label]


#: How a piece is closed: whole, with others, in one task; as one strip, by parts of its columns; or by the general way.
WHOLE, STRIP, REST = 0, 1, 2


def deal_pieces(src: np.ndarray, dst: np.ndarray, rows: int, whole: tuple[int, int], strip: tuple[int, int]) -> tuple[np.ndarray, np.ndarray]:
    """(kind, bin) of each arc. Weakly connected pieces of at most `whole` rows and arcs fill bins of about `rows` rows, large
    ones first; larger ones that their numbers sort are strips, if they have no more rows and arcs than a strip."""
    ids, least = weak_pieces(src, dst)
    names, n_rows = np.unique(least, return_counts=True)
    of = np.searchsorted(names, least[np.searchsorted(ids, src)])
    n = np.bincount(of, minlength=len(names))
    one_way = (np.bincount(of[src <= dst], minlength=len(names)) == 0) | (np.bincount(of[src >= dst], minlength=len(names)) == 0)
    kind = np.where((n_rows <= whole[0]) & (n <= whole[1]), WHOLE, np.where(one_way & (n_rows <= strip[0]) & (n <= strip[1]), STRIP, REST))
    load = np.maximum(n_rows / rows, n / whole[1])
    order = np.argsort(-load, kind="stable")
    filled = np.cumsum(np.where(kind == WHOLE, load, 0)[order])
    bins = np.empty(len(names), np.int64)
    bins[order] = np.concatenate(([0], filled[:-1])).astype(np.int64)
    bins = np.where(kind == WHOLE, bins, np.arange(len(names)))
    return kind[of], bins[of]


def close_whole(src: np.ndarray, dst: np.ndarray) -> Iterator[pa.RecordBatch]:
    """The closure of any graph in one walk: each component adds the sets of its unmarked targets, from right to left."""
    ids, succ = indexed(src, dst)
    walk = components(succ)
    of = [0] * len(ids)
    for c, nodes in enumerate(walk):
        for v in nodes:
            of[v] = c
    inside: list[int] = []
    sets: list[int] = []
    for c, nodes in enumerate(walk):
        bits = sum(1 << v for v in nodes)
        targets = {of[u] for v in nodes for u in succ[v]}
        total = bits if c in targets else 0
        reached = 0
        for d in sorted(targets, reverse=True):  # later ones in the walk reach earlier ones
            if d == c:
                continue
            total |= inside[d]
            if not reached & inside[d]:
                reached |= sets[d]
        inside.append(bits)
        sets.append(total | reached)
    width = -(-len(ids) // 8)
    step = max(1, (8 << 20) // len(ids)) if len(ids) else 1
    for low in range(0, len(ids), step):
        raw = b"".join(sets[c].to_bytes(width, "little") for c in of[low : low + step])
        yield from _pairs_of_bits(ids[low : low + step], ids, np.frombuffer(raw, np.uint8).reshape(-1, width))


def _pairs_of_bits(rows: np.ndarray, columns: np.ndarray, bits: np.ndarray) -> Iterator[pa.RecordBatch]:
    """(src, members) of rows of bits, as many rows at a time as a batch has room for; long lists in several rows."""
    m = len(columns)
    step = max(1, (4 << 20) // m)
    for low in range(0, len(rows), step):
        flat = np.flatnonzero(np.unpackbits(bits[low : low + step], axis=1, count=m, bitorder="little"))
        if not len(flat):
            continue
        base = np.arange(len(bits[low : low + step])) * m
        ends = np.append(np.searchsorted(flat, base), len(flat))
        dst = columns[flat - np.repeat(base, np.diff(ends))]
        cuts = np.unique(np.concatenate([ends, np.arange(0, len(flat), LIST_ROWS)]))
        src = rows[low + flat[cuts[:-1]] // m]
        yield pa.record_batch([pa.array(src, pa.int64()), pa.ListArray.from_arrays(pa.array(cuts, pa.int32()), pa.array(dst, pa.int64()))], names=["src", "members"])


def layers_of(succ: Sequence[Sequence[int]]) -> list[int]:
    out = [0] * len(succ)
    for comp in components(succ):
        v = comp[0]
        if len(comp) > 1 or v in succ[v]:
            raise CyclicGraph("layers need an acyclic graph")
        out[v] = 1 + max((out[u] for u in succ[v]), default=-1)
    return out


def two_pass_rows(succ: Sequence[Sequence[int]], trace: list[tuple[int, int]] | None = None) -> list[int]:
    """Row order in two passes, first below and then above the diagonal; trace gets the sets fetched, in order."""
    rows = [sum(1 << u for u in s) for s in succ]
    for low, high in ((lambda i: 0, lambda i: i), (lambda i: i + 1, lambda i: len(rows))):
        for i in range(len(rows)):
            for j in range(low(i), high(i)):
                if rows[i] >> j & 1:
                    rows[i] |= rows[j]
                    if trace is not None:
                        trace.append((i, j))
    return rows


def column_order(succ: Sequence[Sequence[int]]) -> list[int]:
    rows = [sum(1 << u for u in s) for s in succ]
    for j in range(len(rows)):
        for i in range(len(rows)):
            if rows[i] >> j & 1:
                rows[i] |= rows[j]
    return rows


def in_order(succ: Sequence[Sequence[int]], order: Sequence[tuple[int, int]]) -> list[int]:
    rows = [sum(1 << u for u in s) for s in succ]
    for i, j in order:
        if rows[i] >> j & 1:
            rows[i] |= rows[j]
    return rows


def element_order(n: int, kind: str, strip: int = 1) -> list[tuple[int, int]]:
    """Positions of a matrix in a processing order: column, two_pass, blocked_row or blocked_column (strips of rows, or of columns)."""
    if kind == "column":
        return [(i, j) for j in range(n) for i in range(n)]
    if kind == "two_pass":
        return [(i, j) for i in range(n) for j in range(i)] + [(i, j) for i in range(n) for j in range(i + 1, n)]
    if kind == "blocked_column":
        return [(i, j) for low in range(0, n, strip) for j in range(low, min(n, low + strip)) for i in range(n)]
    if kind == "hybrid":
        return [(i, j) for i in range(n) for j in range(i - 1, -1, -1)]
    out = []
    for low in range(0, n, strip):
        high = min(n, low + strip)
        out += [(i, j) for j in range(low) for i in range(low, high)] + [(i, j) for i in range(low, high) for j in range(low, i)]
    for low in range(0, n, strip):
        high = min(n, low + strip)
        out += [(i, j) for i in range(low, high) for j in range(i + 1, high)] + [(i, j) for j in range(high, n) for i in range(low, high)]
    return out


def depth_first_closure(succ: Sequence[Sequence[int]], fetched: list[int] | None = None) -> list[int]:
    """Components and successor sets in a single walk: sets grow while nodes are still on the stack.

    A node takes over the set of each target that is finished as the walk comes back from it; a target still on the
    stack is of its own component or passes its set on when that one is popped. `fetched` gets the finished sets taken
    over, in order; a target that the set already holds is not fetched (marking, as far as the order of targets allows).
    """
    n = len(succ)
    number, low = [-1] * n, [0] * n
    grown, owner = [0] * n, [-1] * n
    open_nodes: list[int] = []
    clock = 0
    for root in range(n):
        if number[root] >= 0:
            continue
        path = [(root, iter(succ[root]))]
        number[root] = low[root] = clock
        clock += 1
        open_nodes.append(root)
        while path:
            v, todo = path[-1]
            for u in todo:
                if number[u] < 0:
                    number[u] = low[u] = clock
                    clock += 1
                    open_nodes.append(u)
                    path.append((u, iter(succ[u])))
                    break
                if owner[u] < 0:
                    low[v] = min(low[v], number[u])
                elif not grown[v] >> u & 1:
                    grown[v] |= grown[owner[u]]
                    if fetched is not None:
                        fetched.append(u)
                grown[v] |= 1 << u
            else:
                path.pop()
                if low[v] == number[v]:
                    u = -1
                    while u != v:
                        u = open_nodes.pop()
                        owner[u] = v
                        grown[v] |= grown[u]
                if path:
                    above = path[-1][0]
                    low[above] = min(low[above], low[v])
                    if owner[v] >= 0:
                        if fetched is not None and not grown[above] >> v & 1:
                            fetched.append(v)
                        grown[above] |= grown[v]
                    grown[above] |= 1 << v
    return [grown[owner[v]] for v in range(n)]


def basic_hybrid(succ: Sequence[Sequence[int]], immediate: bool = True, marking: bool = True, trace: list[tuple[int, int]] | None = None) -> list[int]:
    """Rows ascending, columns right to left, on a graph whose arcs go from higher to lower numbers."""
    sets: list[int] = []
    for i, own in enumerate(succ):
        arcs = sum(1 << u for u in own)
        if arcs >> i:
            raise CyclicGraph("arcs must go from higher to lower numbers")
        pending = result = arcs
        for j in range(i - 1, -1, -1):
            if not pending >> j & 1:
                continue
            if trace is not None:
                trace.append((i, j))
            new = sets[j] & ~result
            result |= sets[j]
            if marking:
                pending &= ~(sets[j] & arcs)
            if not immediate:
                pending |= new
        sets.append(result)
    return sets


# --- strips -----------------------------------------------------------------------------------------------------
def first_pass(ids: np.ndarray, succ: list[list[int]], order: str) -> pa.Table:
    """Components, layers and numbers of the condensation in one walk. order: layer, or dfs, as the walk leaves them."""
    comp_of = np.empty(len(ids), np.int64)
    found = components(succ)
    for c, nodes in enumerate(found):
        comp_of[nodes] = c
    layer = np.zeros(len(found), np.int64)
    for c, nodes in enumerate(found):  # what a component reaches comes before it
        below = [comp_of[u] for v in nodes for u in succ[v] if comp_of[u] != c]
        layer[c] = 1 + max((layer[d] for d in below), default=-1)
    least = np.asarray([ids[min(nodes)] for nodes in found])
    sizes = np.asarray([len(nodes) for nodes in found])
    cyclic = np.asarray([len(nodes) > 1 or nodes[0] in succ[nodes[0]] for nodes in found])
    place = np.empty(len(found), np.int64)
    place[np.lexsort((least, layer)) if order == "layer" else np.arange(len(found))] = np.arange(1, len(found) + 1)
    return pa.table({"node": pa.array(ids, pa.int64()), "comp": least[comp_of], "comp_size": sizes[comp_of], "cyclic": cyclic[comp_of], "layer": pa.array(layer[comp_of], pa.int32()), "rank": place[comp_of]})


def mark_inside(src: np.ndarray, dst: np.ndarray, marking: bool, immediate: bool, closed: list | None = None) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """The diagonal of a strip: (src, dst, union, place) of its in-block arcs. union tells whether dst's set is added to
    src, which marking leaves out where another target of src reaches dst; place is src's in a topological order.
    Without `immediate` every pair of the strip's own closure is such an element. closed gets the nodes and their sets."""
    ids, succ = indexed(src, dst)
    walk = components(succ)
    if any(len(c) > 1 or c[0] in succ[c[0]] for c in walk):
        raise CyclicGraph("an acyclic graph is asked for")
    place = np.empty(len(ids), np.int64)
    place[[c[0] for c in walk]] = np.arange(len(ids))
    at = place.tolist()
    sets = [0] * len(ids)
    out: list[tuple[int, int, bool]] = []
    for (v,) in walk:
        own, reached, below = sum(1 << u for u in succ[v]), 0, 0
        for u in sorted(succ[v], key=lambda u: -at[u]):  # from right to left: no later target reaches an earlier one
            if not (marking and reached >> u & 1):
                below |= sets[u]
                if marking:
                    reached |= sets[u]
            out.append((v, u, not (marking and reached >> u & 1)))
        sets[v] = own | below
        if not immediate:
            out += [(v, int(u), True) for u in members(sets[v] & ~own)]
    if closed is not None:
        closed += [ids, sets]
    v, u, union = (np.asarray(x) for x in zip(*out, strict=True))
    return ids[v], ids[u], union.astype(bool), place[v]


def pairs_of(ids: np.ndarray, sets: Sequence[int]) -> tuple[np.ndarray, np.ndarray]:
    """(src, dst) of few pairs in long sets: only bytes with a bit are unpacked."""
    src, dst = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    for v, bits in enumerate(sets):
        if bits:
            raw = np.frombuffer(bits.to_bytes((bits.bit_length() + 7) // 8, "little"), np.uint8)
            at = np.flatnonzero(raw)
            byte, bit = np.nonzero(np.unpackbits(raw[at, None], axis=1, bitorder="little"))
            dst.append(at[byte] * 8 + bit)
            src.append(np.full(len(byte), v))
    return ids[np.concatenate(src)], ids[np.concatenate(dst)]


#: Kinds of a strip's elements: only a pair of the closure, or also one whose target's set is added: of the strip, or fetched.
PAIR, INSIDE, FETCH = 0, 1, 2


def close_strip(src: np.ndarray, dst: np.ndarray, kind: np.ndarray, here: np.ndarray, place: np.ndarray, fetched: tuple[np.ndarray, np.ndarray]) -> Iterator[pa.RecordBatch]:
    """The rows of a strip, for one part of the columns. Elements (src, dst, kind); `here` marks dst in this part, `place`
    is src's in the strip's order. fetched: pairs of the fetched sets, columns of this part only."""
    rows = np.unique(src)
    columns = np.unique(np.concatenate([dst[here], fetched[1]]))
    m = len(columns)
    if not m:
        return
    width = -(-m // 8)
    at_once = max(1, (32 << 20) // max(1, m))

    def packed(keys: np.ndarray, i: np.ndarray, x: np.ndarray) -> np.ndarray:
        out = np.zeros((len(keys), width), np.uint8)
        order = np.argsort(i, kind="stable")
        r, c = np.searchsorted(keys, i[order]), np.searchsorted(columns, x[order])
        for low in range(0, len(keys), at_once):
            a, b = np.searchsorted(r, [low, low + at_once])
            flat = np.zeros((min(at_once, len(keys) - low), m), bool)
            flat[r[a:b] - low, c[a:b]] = True
            out[low : low + at_once] = np.packbits(flat, axis=1, bitorder="little")
        return out

    sets = packed(rows, src[here], dst[here])
    below = np.unique(fetched[0])
    if len(below):
        taken = packed(below, *fetched)
        use = np.flatnonzero((kind == FETCH) & np.isin(dst, below))
        use = use[np.argsort(src[use], kind="stable")]
        r, j = np.searchsorted(rows, src[use]), np.searchsorted(below, dst[use])
        step = max(1, (32 << 20) // width)
        for low in range(0, len(use), step):
            own, first = np.unique(r[low : low + step], return_index=True)
            sets[own] |= np.bitwise_or.reduceat(taken[j[low : low + step]], first, axis=0)
    use = np.flatnonzero((kind == INSIDE) & np.isin(dst, rows))
    use = use[np.argsort(place[use], kind="stable")]
    if len(use):
        r, j = np.searchsorted(rows, src[use]), np.searchsorted(rows, dst[use])
        first = np.flatnonzero(np.concatenate(([True], r[1:] != r[:-1])))
        for a, b in zip(first.tolist(), [*first[1:].tolist(), len(r)], strict=True):
            sets[r[a]] |= np.bitwise_or.reduce(sets[j[a:b]], axis=0)
    yield from _pairs_of_bits(rows, columns, sets)
