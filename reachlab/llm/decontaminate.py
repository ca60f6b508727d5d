"""Benchmark decontamination by approximate matching.

Texts and test items are reduced to lower-case words with single spaces. An item of length n may differ from a stretch of
a document by k = floor(rate * n) edits; cut into k + 1 pieces, at least one of them must occur unchanged. One
automaton finds all pieces of all items in a single pass over a text. A hit grows upwards: the stretch for two, four, ...
neighbouring pieces may have one edit less than it has pieces, and the whole item k edits; each step is verified by
Myers' bit-parallel distance, here on integers of any length, so that items of any length need no special case. An item
without a budget (under 10 characters at the usual rate) must be whole words of the document: `art` is not in `started`.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from reachlab.llm.common import release, text_bytes

RATE = 0.1
#: Bytes of test items in one pass; a larger benchmark takes more passes over the documents.
BLOCK_BYTES = 16 << 20
_GAPS = re.compile(r"[\W_]+")


def normal(text: str | None) -> str:
    return _GAPS.sub(" ", (text or "").lower()).strip()


def best_end(pattern: str, text: str, most: int) -> tuple[int, int] | None:
    """(edits, end): the fewest edits that turn the pattern into a stretch of the text, and the first end of such a
    stretch; None if they are more than `most`."""
    m = len(pattern)
    peq: dict[str, int] = {}
    for k, c in enumerate(pattern):
        peq[c] = peq.get(c, 0) | 1 << k
    full, top = (1 << m) - 1, 1 << (m - 1)
    up, down, score, best = full, 0, m, (most + 1, -1)
    for j, c in enumerate(text):
        eq = peq.get(c, 0)
        same = eq | down
        eq |= (((eq & up) + up) ^ up)
        rise, fall = down | ~(eq | up) & full, up & eq
        if rise & top:
            score += 1
        elif fall & top:
            score -= 1
        rise = rise << 1 & full
        fall = fall << 1 & full
        up = fall | ~(same | rise) & full
        down = rise & same
        if score < best[0]:
            best = (score, j + 1)
            if not score:
                break
    return best if best[0] <= most else None


@dataclass(frozen=True)
class Node:
    """A stretch of an item of `pieces` pieces, which may have pieces - 1 edits."""

    start: int
    end: int
    pieces: int
    parent: Node | None


class Matcher:
    def __init__(self, items: list[tuple[int, str]], rate: float = RATE):
        import ahocorasick

        self.automaton = ahocorasick.Automaton()
        self.items: list[tuple[int, str]] = []
        found: dict[str, list[tuple[int, Node]]] = {}
        for item, text in items:
            pattern = normal(text)
            if not pattern:
                continue
            k = int(rate * len(pattern))
            bounds = [len(pattern) * p // (k + 1) for p in range(k + 2)]
            number = len(self.items)
            self.items.append((item, pattern))

            def leaves(low: int, high: int, parent: Node | None, pattern=pattern, bounds=bounds, number=number) -> None:
                node = Node(bounds[low], bounds[high], high - low, parent)
                if high - low == 1:
                    found.setdefault(pattern[node.start : node.end], []).append((number, node))
                else:
                    leaves(low, (low + high) // 2, node)
                    leaves((low + high) // 2, high, node)

            leaves(0, k + 1, None)
        for piece, owners in found.items():
            self.automaton.add_word(piece, (len(piece), owners))
        self.automaton.make_automaton()

    def find(self, text: str | None) -> list[tuple[int, int, int]]:
        """(item, edits, end in the normalised text), the best of each item, in order of items."""
        if not self.items or not text:
            return []
        low = normal(text)
        best: dict[int, tuple[int, int]] = {}
        failed: set[tuple[int, int, int, int]] = set()
        for last, (size, owners) in self.automaton.iter(low):
            begin = last + 1 - size
            for number, leaf in owners:
                pattern = self.items[number][1]
                if number in best and best[number][0] == 0:
                    continue
                if leaf.parent is None and (low[max(0, begin - 1) : begin].strip() or low[last + 1 : last + 2].strip()):
                    continue  # a part of a word
                node, ok = leaf, True
                while (node := node.parent) is not None:
                    shift = begin - (leaf.start - node.start)
                    place = (number, node.start, node.end, shift)
                    if place in failed:
                        ok = False
                        break
                    k = node.pieces - 1
                    head = max(0, shift - k)
                    hit = best_end(pattern[node.start : node.end], low[head : shift + node.end - node.start + k], k)
                    if hit is None:
                        failed.add(place)
                        ok = False
                        break
                if ok:
                    root_hit = (hit[0], head + hit[1]) if leaf.parent is not None else (0, last + 1)
                    best[number] = min(best.get(number, root_hit), root_hit)
                    if leaf.parent is not None:
                        failed.add((number, 0, len(pattern), begin - leaf.start))
        return sorted((self.items[number][0], edits, end) for number, (edits, end) in best.items())


def blocks(benchmark: DataFrame, id_col: str = "item_id", text_col: str = "text", most: int = BLOCK_BYTES) -> Iterator[list[tuple[int, str]]]:
    """The items, in blocks of about `most` bytes."""
    n = max(1, -(-text_bytes(benchmark, text_col) // most))
    rows = benchmark.where(F.col(text_col).isNotNull()).select(id_col, text_col)
    for k in range(n):
        part = rows if n == 1 else rows.where(F.pmod(F.xxhash64(id_col), F.lit(n)) == k)
        yield [(r[0], r[1]) for r in part.collect()]


def contaminated(df: DataFrame, benchmark: DataFrame, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",), rate: float = RATE) -> DataFrame:
    """One row per document and test item found in it: item_id, edits, and where the stretch ends in the normalised text.

    Null and empty documents match nothing, nor do items without a letter or digit; equal items are all reported. Long
    texts are read whole. Repeated rows repeat, extra columns are not read, an empty benchmark gives no rows.
    """
    schema = T.StructType([df.schema[c] for c in keep] + [T.StructField("item_id", T.LongType()), T.StructField("edits", T.LongType()), T.StructField("ends", T.LongType())])
    names = [f.name for f in schema.fields]
    rows = df.select(*keep, df[text_col].alias("__text"))

    def one(items: list[tuple[int, str]]) -> DataFrame:
        def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
            matcher = Matcher(items, rate)
            for b in batches:
                kept = [b.iloc[:, k].tolist() for k in range(len(keep))]
                yield pd.DataFrame([(*(c[k] for c in kept), *m) for k, t in enumerate(b.iloc[:, -1]) for m in matcher.find(t)], columns=names)

        return rows.mapInPandas(run, schema)

    out = None
    for items in blocks(benchmark):
        out = one(items) if out is None else out.unionByName(one(items))
    return out


def drop_contaminated(df: DataFrame, benchmark: DataFrame, text_col: str = "text", rate: float = RATE) -> DataFrame:
    """The rows whose text holds no test item, all columns as they are.

    Null and empty texts stay, and so do rows with null ids; repeated rows stay or go together. An empty benchmark drops
    nothing, an empty table gives no rows; columns may have any names, as only the text is read.
    """
    at = df.columns.index(text_col)

    def one(df: DataFrame, items: list[tuple[int, str]]) -> DataFrame:
        def run(batches: Iterator) -> Iterator:
            import pyarrow as pa

            matcher = Matcher(items, rate)
            for b in batches:
                yield b.filter(pa.array([not matcher.find(t) for t in b.column(at).to_pylist()], pa.bool_()))
            release()

        return df.mapInArrow(run, df.schema)

    for items in blocks(benchmark):
        df = one(df, items)
    return df
