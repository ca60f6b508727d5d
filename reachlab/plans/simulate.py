"""Order-exact simulation of the closure algorithms under a memory budget in tuples. Sets are Python integers.

Every simulator ends with the closure it computed, which the caller compares with another; costs count tuples.
"""

from __future__ import annotations

import hashlib
import heapq
from collections import OrderedDict
from collections.abc import Sequence
from dataclasses import asdict, dataclass, field

from reachlab.operators import kernels
from reachlab.operators.matrix import grid_block
from reachlab.schemas import GraphError, Infeasible


@dataclass
class Cost:
    sort_reads: int = 0
    sort_writes: int = 0
    r_i: int = 0
    w_i: int = 0
    r_j: int = 0
    excess_reads: int = 0
    excess_writes: int = 0
    reblock_reads: int = 0
    unions: int = 0
    #: Tuples of added sets that were there already.
    duplicates: int = 0
    closure: list[int] = field(default_factory=list)
    #: Sets fetched, in order: (first row of the strip, or the row; the set), and their size at that time.
    trace: list[tuple[int, int, int]] = field(default_factory=list)

    @property
    def total(self) -> int:
        return self.sort_reads + self.sort_writes + self.r_i + self.w_i + self.r_j + self.reblock_reads

    def record(self) -> dict[str, int]:
        out = {k: v for k, v in asdict(self).items() if k not in ("closure", "trace")}
        return out | {"total": self.total}


def topological(succ: Sequence[Sequence[int]], order: str = "layer") -> list[list[int]]:
    """The same graph with nodes renumbered so that arcs go from higher to lower numbers. order: layer; dfs, as a walk
    leaves them; id, the numbers as they are, which must be such an order; random, any such order by hashes."""
    layer = kernels.layers_of(succ)
    if order == "layer":
        order = sorted(range(len(succ)), key=lambda v: (layer[v], v))
    elif order == "dfs":
        order = [c[0] for c in kernels.components(succ)]
    elif order == "id":
        if any(u >= v for v, own in enumerate(succ) for u in own):
            raise GraphError("the numbers are no topological order")
        order = list(range(len(succ)))
    elif order == "random":
        order = _random_order(succ)
    else:
        raise GraphError(f"no such order: {order}")
    place = {v: k for k, v in enumerate(order)}
    return [sorted(place[u] for u in succ[v]) for v in order]


def _random_order(succ: Sequence[Sequence[int]]) -> list[int]:
    """A node comes once its targets have; among those that may come the one with the smallest hash."""
    key = [hashlib.md5(f"topological:{v}".encode()).digest() for v in range(len(succ))]
    left, above = [len(s) for s in succ], [[] for _ in succ]
    for v, own in enumerate(succ):
        for u in own:
            above[u].append(v)
    ready = [(key[v], v) for v, n in enumerate(left) if not n]
    heapq.heapify(ready)
    out = []
    while ready:
        _, v = heapq.heappop(ready)
        out.append(v)
        for u in above[v]:
            left[u] -= 1
            if not left[u]:
                heapq.heappush(ready, (key[u], u))
    return out


def shuffled(succ: Sequence[Sequence[int]], seed: str = "order") -> list[list[int]]:
    """Nodes renumbered by a hash: an order that says nothing about the graph."""
    order = sorted(range(len(succ)), key=lambda v: hashlib.md5(f"{seed}:{v}".encode()).digest())
    place = {v: k for k, v in enumerate(order)}
    return [sorted(place[u] for u in succ[v]) for v in order]


def strips(succ: Sequence[Sequence[int]], memory: int, hybrid: bool = True, load_fraction: float = 0.1, marking: bool = True, immediate: bool = True, buffer_previous: bool = False) -> Cost:
    """Hybrid, or blocked row in one pass, on a graph in topological numbers; strips load greedily and shrink when full."""
    n = len(succ)
    arcs = [sum(1 << u for u in s) for s in succ]
    size = [len(s) for s in succ]
    n_arcs = sum(size)
    done: list[int] = []
    cost = Cost(sort_reads=n_arcs, sort_writes=n_arcs, r_i=n_arcs)
    row_cost = 2 if hybrid else 1
    held: dict[int, int] = {}
    low = 0
    while low < n:
        rows, load = [], 0
        for r in range(low, n):
            if rows and load + row_cost * size[r] > load_fraction * memory:
                break
            rows.append(r)
            load += row_cost * size[r]
        result = {r: arcs[r] for r in rows}
        pending = {r: arcs[r] for r in rows}
        live = sum(size[r] for r in rows)
        for j in range(low - 1, -1, -1) if hybrid else range(low):
            users = [r for r in rows if (pending if hybrid else result)[r] >> j & 1]
            if not users:
                continue
            fetched = done[j].bit_count()
            old = sum(size[r] for r in rows) if hybrid else 0
            while live + old + sum(held.values()) + (0 if j in held else fetched) > memory and (len(rows) > 1 or held):
                if held:
                    del held[min(held)]
                    continue
                last = rows.pop()
                cost.reblock_reads += size[last]
                live -= result.pop(last).bit_count()
                old -= size[last] if hybrid else 0
                pending.pop(last)
            users = [r for r in users if r in result]
            if not users:
                continue
            if live + (0 if j in held else fetched) > memory:
                raise Infeasible(f"{memory} tuples don't hold a row and a fetched set")
            if j not in held:
                cost.r_j += fetched
                cost.trace.append((low, j, fetched))
            for r in users:
                cost.unions += 1
                new = done[j] & ~result[r]
                cost.duplicates += fetched - new.bit_count()
                result[r] |= done[j]
                live += new.bit_count()
                if hybrid and marking:
                    pending[r] &= ~(done[j] & arcs[r])
                if hybrid and not immediate:
                    pending[r] |= new
            held.pop(j, None)
        at = 0
        while at < len(rows):
            r = rows[at]
            for j in range(r - 1, low - 1, -1) if hybrid else range(low, r):
                if (pending if hybrid else result)[r] >> j & 1:
                    cost.unions += 1
                    new = result[j] & ~result[r]
                    cost.duplicates += (result[j] & result[r]).bit_count()
                    result[r] |= result[j]
                    live += new.bit_count()
                    if hybrid and marking:
                        pending[r] &= ~(result[j] & arcs[r])
                    if hybrid and not immediate:
                        pending[r] |= new & ~((1 << low) - 1)
            held = {} if live + sum(held.values()) > memory else held
            # rows that have grown beyond the memory: the last ones open the next strip
            while len(rows) > 1 and live + (sum(size[x] for x in rows) if hybrid else 0) > memory:
                last = rows.pop()
                cost.reblock_reads += size[last]
                live -= result.pop(last).bit_count()
                pending.pop(last)
            at += 1
        done += [result[r] for r in rows]
        held = {r: result[r].bit_count() for r in rows} if buffer_previous else {}
        low += len(rows)
    cost.w_i = sum(s.bit_count() for s in done)
    cost.closure = done
    return cost


def two_pass_strips(succ: Sequence[Sequence[int]], memory: int, load_fraction: float = 0.1) -> Cost:
    """Blocked row on arbitrary numbers: first the elements below the diagonal, then those above; no sorting.

    Strips load greedily and are written once in each pass. A strip that has grown beyond the memory gives its last rows
    back, as they were: they open the next strip and are read again."""
    n = len(succ)
    stored = [sum(1 << u for u in s) for s in succ]
    cost = Cost()
    for first in (True, False):
        low = 0
        while low < n:
            rows, load = [], 0
            for r in range(low, n):
                size = stored[r].bit_count()
                if rows and load + size > load_fraction * memory:
                    break
                rows.append(r)
                load += size
            cost.r_i += load
            result = {r: stored[r] for r in rows}

            def give_back(need: int) -> None:
                while sum(x.bit_count() for x in result.values()) + need > memory:
                    if len(rows) == 1:
                        raise Infeasible(f"{memory} tuples don't hold a row and a fetched set")
                    result.pop(rows.pop())
                    cost.reblock_reads += stored[low + len(rows)].bit_count()

            def outside(columns: Sequence[int]) -> None:
                for j in columns:
                    if not any(result[r] >> j & 1 for r in rows):
                        continue
                    size = stored[j].bit_count()
                    give_back(size)
                    mine = [r for r in rows if result[r] >> j & 1]
                    if not mine:
                        continue
                    cost.r_j += size
                    cost.trace.append((low, j, size))
                    for r in mine:
                        cost.unions += 1
                        cost.duplicates += (result[r] & stored[j]).bit_count()
                        result[r] |= stored[j]

            def inside() -> None:
                at = 0
                while at < len(rows):
                    r = rows[at]
                    for j in list(rows[:at] if first else rows[at + 1 :]):
                        if j in result and result[r] >> j & 1:
                            cost.unions += 1
                            cost.duplicates += (result[r] & result[j]).bit_count()
                            result[r] |= result[j]
                            if not first:
                                give_back(0)
                                if r not in result:
                                    break
                    give_back(0)
                    at += 1

            if first:
                outside(range(low))
                inside()
            else:
                inside()
                # rows given back are outside now, and may have been added as they were
                outside([*range(low + len(rows), n)])
            for r in rows:
                stored[r] = result[r]
            cost.w_i += sum(stored[r].bit_count() for r in rows)
            low += len(rows)
    cost.closure = stored
    return cost


def depth_first(succ: Sequence[Sequence[int]], memory: int, buffering: bool = True, marking: bool = True, child_order: str = "arrival", deferred: bool = False) -> Cost:
    """One walk with the stack of growing sets in memory; the set at the bottom is paged out first, finished sets are
    kept while there is room. deferred keeps unions back until marking can apply: it saves unions, not fetches."""
    n = len(succ)
    arcs = [sum(1 << u for u in s) for s in succ]
    key = {"asc": lambda v: v, "desc": lambda v: -v, "arrival": lambda v: hashlib.md5(f"child:{v}".encode()).digest()}[child_order]
    sets, finished, entered = [0] * n, [False] * n, [False] * n
    cost = Cost()
    resident: OrderedDict[int, int] = OrderedDict()
    dirty: set[int] = set()
    buffered: OrderedDict[int, int] = OrderedDict()
    used = 0

    def room(need: int, keep: int) -> None:
        nonlocal used
        while used + need > memory and buffered:
            used -= buffered.popitem(last=False)[1]
        for v in list(resident):
            if used + need <= memory:
                return
            if v != keep:
                if v in dirty:
                    cost.w_i += resident[v]
                    dirty.discard(v)
                used -= resident.pop(v)

    def bring(v: int) -> None:
        nonlocal used
        if v not in resident:
            room(sets[v].bit_count(), v)
            cost.r_i += sets[v].bit_count()
            resident[v] = sets[v].bit_count()
            used += resident[v]

    for root in sorted(range(n), key=key):
        if entered[root]:
            continue
        walk: list[tuple[int, list[int]]] = []

        def enter(v: int) -> None:
            nonlocal used
            entered[v] = True
            sets[v] = arcs[v]
            room(len(succ[v]), v)
            cost.r_i += len(succ[v])
            resident[v] = len(succ[v])
            used += resident[v]
            walk.append((v, sorted(succ[v], key=key, reverse=True)))

        enter(root)
        covered: dict[int, int] = {}
        while walk:
            v, todo = walk[-1]
            if todo:
                u = todo[-1]
                if not entered[u]:
                    enter(u)
                    continue
                if not finished[u]:
                    raise GraphError("the graph has a cycle: condense it first")
                todo.pop()
                if marking and covered.get(v, 0) >> u & 1:
                    continue
                bring(v)
                if u not in buffered:
                    need = sets[u].bit_count()
                    room(need, v)
                    cost.r_j += need
                    cost.trace.append((v, u, need))
                    if buffering:
                        buffered[u] = need
                        used += need
                else:
                    buffered.move_to_end(u)
                covered[v] = covered.get(v, 0) | sets[u]
                if not deferred or sets[u] & ~sets[v]:
                    cost.unions += 1
                    cost.duplicates += (sets[u] & sets[v]).bit_count()
                grown = (sets[v] | sets[u]).bit_count()
                room(grown - resident[v], v)
                used += grown - resident[v]
                resident[v] = grown
                if sets[u] & ~sets[v]:
                    dirty.add(v)
                sets[v] |= sets[u]
            else:
                walk.pop()
                bring(v)
                finished[v] = True
                covered.pop(v, None)
                cost.w_i += sets[v].bit_count()
                dirty.discard(v)
                size = resident.pop(v)
                if buffering:
                    buffered[v] = size
                else:
                    used -= size
    n_arcs, n_closure = sum(map(len, succ)), sum(s.bit_count() for s in sets)
    cost.excess_reads, cost.excess_writes = cost.r_i - n_arcs, cost.w_i - n_closure
    cost.closure = sets
    return cost


def grid(succ: Sequence[Sequence[int]], memory: int, triangular: bool = False) -> Cost:
    """Squares whose side follows from the memory; for each pivot, left squares row by row, the others column by column.
    Empty squares cost nothing, a changed square is written. triangular: a sorted graph, squares above the diagonal left out."""
    n, b = len(succ), grid_block(memory)
    if not b:
        raise GraphError("no square fits in this memory")
    f = -(-n // b)
    width = (1 << b) - 1
    rows = [sum(1 << u for u in s) for s in succ]
    cost = Cost()
    if triangular:
        cost.sort_reads = cost.sort_writes = sum(map(len, succ))
    part = lambda r, j: rows[r] >> (j * b) & width
    tuples = lambda i, j: sum(part(r, j).bit_count() for r in range(i * b, min(n, i * b + b)))

    for k in range(f):
        own = range(k * b, min(n, k * b + b))
        before = tuples(k, k)
        cost.r_i += before
        star = {r: part(r, k) | 1 << (r - k * b) for r in own}
        for j in own:
            for r in own:
                if star[r] >> (j - k * b) & 1:
                    star[r] |= star[j]
                    cost.unions += 1
        for r in own:
            rows[r] |= (star[r] & ~(1 << (r - k * b))) << (k * b)
        if tuples(k, k) != before:
            cost.w_i += tuples(k, k)
        for i in range(k, f) if triangular else range(f):
            left = tuples(i, k)
            if not left:
                continue
            cost.r_j += left
            through = {}
            for r in range(i * b, min(n, i * b + b)):
                bits, t = part(r, k), 0
                while bits:
                    low = bits & -bits
                    t |= star[k * b + low.bit_length() - 1]
                    bits ^= low
                through[r] = t
            for j in range(k + 1) if triangular else range(f):
                right = tuples(k, j)
                if not right:
                    continue
                was = tuples(i, j)
                cost.r_j += right
                cost.r_i += was
                for r, t in through.items():
                    gained = 0
                    while t:
                        low = t & -t
                        gained |= part(k * b + low.bit_length() - 1, j)
                        t ^= low
                    cost.duplicates += (part(r, j) & gained).bit_count()
                    rows[r] |= gained << (j * b)
                    cost.unions += 1
                if tuples(i, j) != was:
                    cost.w_i += tuples(i, j)
            for r, t in through.items():
                rows[r] |= t << (k * b) if i != k else 0
    cost.closure = rows
    return cost
