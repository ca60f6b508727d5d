"""Token counts that follow edits.

A document's pre-tokens hang, a few dozen to a leaf, under a segment tree whose nodes hold sums of token counts. An edit
re-encodes the leaves it touches, and, where the split of the text into pre-tokens could change beyond them, the
next ones until old and new boundaries meet; the sums on the way to the root are then updated.

Trees are kept: with_trees() stores a document's leaves (their characters and tokens) in a column beside its text, and
update_trees() takes them from there, so that only what edits touch is tokenized again. The sums above the leaves
follow from them and are not stored.
"""

from __future__ import annotations

import base64
import re
import uuid
from collections.abc import Iterator

import numpy as np
from reachlab import _tokenizer_assets
import pyarrow as pa
import pyarrow.compute as pc
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from reachlab.llm.common import release, shared_folder

VOCABULARY = "byte_bpe_50k.tiktoken"
LEAF = 64
#: No alternative of the pre-token pattern looks further past its own end than this many characters.
CONTEXT = 3
_KEEP = 500_000
_PLAIN = re.compile("[\t\n\r -~¡-©«-±´¶-¸»¿-ſ‐-‧€]*")
_SHORT = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d| ?[^\W\d_]+| ?[0-9]+| ?(?:[^\s\w]|_)+|\s+(?!\S)|\s+")
_LONG = regex.compile(_tokenizer_assets.PATTERN)


class Counter:
    """How many tokens a pre-token has."""

    def __init__(self, path: str):
        import tiktoken

        with open(path, "rb") as f:
            ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
        self.encoding = tiktoken.Encoding("file", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
        self.known: dict[str, int] = {}

    @staticmethod
    def split(text: str) -> list[str]:
        return (_SHORT if _PLAIN.fullmatch(text) else _LONG).findall(text)

    def counts(self, tokens: list[str]) -> list[int]:
        new = {t for t in tokens if t not in self.known}
        if len(self.known) + len(new) > _KEEP:
            self.known, new = {}, set(tokens)
        for t in new:
            self.known[t] = len(self.encoding.encode_ordinary(t))
        return list(map(self.known.__getitem__, tokens))


_COUNTERS: dict[str, Counter] = {}


def counter(path: str | None = None) -> Counter:
    path = path or _tokenizer_assets.path(VOCABULARY)
    if path not in _COUNTERS:
        _COUNTERS[path] = Counter(path)
    return _COUNTERS[path]


class TokenTree:
    """Leaves are stretches of text that begin and end at pre-token boundaries. sums[1] is the root, the children of
    node k are 2k and 2k+1; sizes holds numbers of characters, counts numbers of tokens."""

    def __init__(self, text: str, count: Counter, leaves: tuple[np.ndarray, np.ndarray] | None = None):
        """leaves: characters and tokens of each leaf, where they are known; then nothing is tokenized."""
        self.count = count
        self.reencoded = 0
        if leaves is None:
            self._build(self._leaves(text))
        else:
            ends = np.cumsum(leaves[0]).tolist()
            if (ends[-1] if ends else 0) != len(text):
                raise ValueError("a tree of another text")
            self._build([(text[a:b], n) for a, b, n in zip([0, *ends], ends, leaves[1].tolist(), strict=False)])

    def leaves(self) -> tuple[np.ndarray, np.ndarray]:
        """Characters and tokens of the leaves that hold text."""
        own = self.sums[:, self.width : self.width + self.used]
        full = own[1] > 0
        return own[1][full], own[0][full]

    def _leaves(self, text: str) -> list[tuple[str, int]]:
        tokens = self.count.split(text)
        counts = self.count.counts(tokens)
        return [("".join(tokens[k : k + LEAF]), sum(counts[k : k + LEAF])) for k in range(0, len(tokens), LEAF)]

    def _build(self, leaves: list[tuple[str, int]]) -> None:
        self.width = 1 << max(0, len(leaves) - 1).bit_length()
        self.texts = [t for t, _ in leaves] + [""] * (self.width - len(leaves))
        self.used = len(leaves)
        own = np.zeros((2, self.width), np.int64)
        own[:, : len(leaves)] = [[n for _, n in leaves], [len(t) for t, _ in leaves]] if leaves else 0
        levels = [own]
        while levels[-1].shape[1] > 1:
            levels.append(levels[-1][:, ::2] + levels[-1][:, 1::2])
        self.sums = np.concatenate([np.zeros((2, 1), np.int64), *levels[::-1]], axis=1)

    @property
    def tokens(self) -> int:
        return int(self.sums[0, 1])

    @property
    def chars(self) -> int:
        return int(self.sums[1, 1])

    def text(self) -> str:
        return "".join(self.texts)

    def _find(self, at: int) -> tuple[int, int]:
        """The leaf with character `at` (the last one with text at the very end), and the place in it."""
        if at >= self.chars and self.used:
            return self.used - 1, at - (self.chars - len(self.texts[self.used - 1]))
        node = 1
        while node < self.width:
            node *= 2
            if at >= (left := int(self.sums[1, node])):
                at -= left
                node += 1
        return node - self.width, at

    def _set(self, leaf: int, text: str, n: int) -> None:
        self.texts[leaf] = text
        node = leaf + self.width
        change = np.asarray([n, len(text)]) - self.sums[:, node]
        while node:
            self.sums[:, node] += change
            node //= 2

    def edit(self, at: int, cut: int, put: str) -> None:
        """Replace `cut` characters from `at` by `put`; both ends are moved into the text where they lie outside."""
        at = min(max(at, 0), self.chars)
        cut = min(max(cut, 0), self.chars - at)
        if not cut and not put:
            return
        first, _ = self._find(max(0, at - CONTEXT))
        last, _ = self._find(max(0, at + cut - 1) if cut else at)
        last = max(first, last)
        start = self._start(first)
        old = "".join(self.texts[first : last + 1])
        new = old[: at - start] + put + old[at - start + cut :]
        while True:
            after = last + 1
            while after < self.used and not self.texts[after]:
                after += 1
            look = self.texts[after] if after < self.used else ""
            if not look:
                tokens, fits = self.count.split(new), True
            else:
                ends, tokens = 0, []
                for t in self.count.split(new + look):
                    if ends >= len(new):
                        break
                    tokens.append(t)
                    ends += len(t)
                fits = ends == len(new)
            if fits:
                break
            new, last = new + look, after
        self.reencoded += len(new)
        counts = self.count.counts(tokens)
        n_leaves = last - first + 1
        if len(tokens) > 4 * LEAF * n_leaves or not self.used:
            parts = [("".join(tokens[k : k + LEAF]), sum(counts[k : k + LEAF])) for k in range(0, len(tokens), LEAF)]
            keep = [(t, int(self.sums[0, self.width + k])) for k, t in enumerate(self.texts[: self.used])]
            self._build([x for x in keep[:first] + parts + keep[last + 1 :] if x[0]])
            return
        share = -(-len(tokens) // n_leaves)
        for k in range(n_leaves):
            part = slice(k * share, (k + 1) * share)
            self._set(first + k, "".join(tokens[part]), sum(counts[part]))

    def _start(self, leaf: int) -> int:
        node, total = leaf + self.width, 0
        while node > 1:
            if node % 2:
                total += int(self.sums[1, node - 1])
            node //= 2
        return total


TREE = T.StructType([T.StructField("chars", T.ArrayType(T.IntegerType())), T.StructField("tokens", T.ArrayType(T.IntegerType()))])
SCHEMA = [T.StructField(n, T.LongType()) for n in ("tokens_before", "tokens_after", "chars_after", "n_leaves", "n_edits", "chars_reencoded")]
EDITS = "array<struct<at:bigint,cut:bigint,put:string>>"
#: Edits that a broadcast may hold (at some 100 bytes each); beyond it trees and edits meet in a shuffle.
BROADCAST_EDITS = 200_000


def _trees_of(batch: pa.RecordBatch, texts: int, trees: int) -> Iterator[tuple[str, tuple[np.ndarray, np.ndarray] | None]]:
    """The text and the stored leaves of each row, None where there are none."""
    column = batch.column(trees)
    stored = [pc.struct_field(column, k) for k in (0, 1)]
    for k, text in enumerate(batch.column(texts).to_pylist()):
        leaves = tuple(np.asarray(s[k].values.to_numpy(zero_copy_only=False), np.int64) for s in stored) if column[k].is_valid else None
        yield text or "", leaves


def with_trees(df: DataFrame, text_col: str = "text", tree_col: str = "tree", tokenizer_path: str | None = None) -> DataFrame:
    """The same rows with the segment tree of each text in a column: written beside the texts, it is what later edits start
    from. Null text counts as empty, with a tree without leaves. A column of that name is replaced; an empty table gives
    no rows; rows are independent."""
    rest = df.drop(tree_col)
    at = rest.columns.index(text_col)
    schema = T.StructType([*rest.schema.fields, T.StructField(tree_col, TREE)])
    arrow = to_arrow_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(tokenizer_path)
        for b in batches:
            made = [TokenTree(t or "", count).leaves() for t in b.column(at).to_pylist()]
            trees = pa.array([{"chars": c, "tokens": n} for c, n in made], arrow.field(tree_col).type)
            yield pa.record_batch([*b.columns, trees], schema=arrow)
        release()

    return rest.mapInArrow(run, schema)


def update_trees(df: DataFrame, text_col: str = "text", tree_col: str = "tree", edits_col: str = "edits", keep: tuple[str, ...] = ("doc_id",), tokenizer_path: str | None = None, keep_text: bool = False) -> DataFrame:
    """Token counts of each document before and after its edits (array of at, cut, put in characters, applied in order),
    from its stored tree; with keep_text also the new text and the new tree, to be stored in their place.

    Null text counts as empty, null edits as none, a null part of an edit as 0 or empty; places outside the text are
    moved to its ends. A row without a tree gets one built. A tree whose leaves don't add up to the text raises.
    chars_reencoded tells how much text was tokenized. Rows are independent, extra columns are not read, an empty table
    gives no rows. Memory is bounded by the trees of one batch's longest text.
    """
    schema = T.StructType([df.schema[c] for c in keep] + SCHEMA + [T.StructField("text", T.StringType()), T.StructField("tree", TREE)] * keep_text)
    arrow = to_arrow_schema(schema)
    width = len(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count = counter(tokenizer_path)
        for b in batches:
            rows = []
            for (text, leaves), edits in zip(_trees_of(b, width, width + 1), b.column(width + 2).to_pylist(), strict=True):
                tree = TokenTree(text, count, leaves)
                before, made = tree.tokens, 0
                if leaves is None:
                    tree.reencoded = len(text)
                for e in edits or ():
                    if e is not None:
                        tree.edit(int(e["at"] or 0), int(e["cut"] or 0), e["put"] or "")
                        made += 1
                row = (before, tree.tokens, tree.chars, tree.used, made, tree.reencoded)
                rows.append((*row, tree.text(), dict(zip(("chars", "tokens"), tree.leaves(), strict=True))) if keep_text else row)
            columns = list(zip(*rows, strict=True)) or [()] * (len(schema) - width)
            yield pa.record_batch([*b.columns[:width], *(pa.array(c, f.type) for c, f in zip(columns, list(arrow)[width:], strict=True))], schema=arrow)
        release()

    return df.select(*keep, df[text_col].alias("__text"), df[tree_col].cast(TREE).alias("__tree"), df[edits_col].cast(EDITS).alias("__edits")).mapInArrow(run, schema)


def edits_by_document(edits: DataFrame, id_col: str = "doc_id", order_col: str = "seq") -> DataFrame:
    """(doc_id, edits) from a table of single edits (doc_id, seq, at, cut, put): a document's in the order of seq. The edits
    of one document apply one after the other, so they are one row."""
    one = F.struct(F.col(order_col).alias("seq"), "at", "cut", "put")
    return edits.groupBy(id_col).agg(F.transform(F.array_sort(F.collect_list(one)), lambda e: F.struct(e["at"].alias("at"), e["cut"].alias("cut"), e["put"].alias("put"))).cast(EDITS).alias("edits"))


def apply_edits(stored: DataFrame, edits: DataFrame, id_col: str = "doc_id", **options) -> DataFrame:
    """update_trees() of a stored table (id, text, tree) by a table of edits: texts and trees stay where they are as long as
    the edits are few enough to be sent to them. Only edited documents are returned; edits of unknown ids do nothing."""
    grouped = edits_by_document(edits, id_col)
    few = edits.count() <= BROADCAST_EDITS
    return update_trees(stored.drop("edits").join(F.broadcast(grouped) if few else grouped, id_col), keep=(id_col,), **options)


def count_edited(df: DataFrame, text_col: str = "text", edits_col: str = "edits", keep: tuple[str, ...] = ("doc_id",), tokenizer_path: str | None = None, keep_text: bool = False) -> DataFrame:
    """with_trees(), written down in the shared folder, then update_trees() from what was written: texts are tokenized once,
    and the edits touch the stored trees only."""
    path = f"{shared_folder(df.sparkSession)}/trees-{uuid.uuid4().hex}"
    kept = df.select(*keep, df[text_col].alias("text"), df[edits_col].cast(EDITS).alias("edits"))
    with_trees(kept, "text", "tree", tokenizer_path).write.parquet(path)
    return update_trees(df.sparkSession.read.parquet(path), keep=keep, tokenizer_path=tokenizer_path, keep_text=keep_text)


def sample_edits(df: DataFrame, text_col: str = "text") -> DataFrame:
    """Adds `edits`: a phrase put in after a third, some characters cut out in the middle, the last word replaced. Null text
    counts as empty: there the same edits meet at its one place. A column of that name is replaced."""
    n = F.coalesce(F.length(text_col), F.lit(0)).cast("long")
    one = lambda at, cut, put: F.struct(at.cast("long").alias("at"), cut.cast("long").alias("cut"), put.alias("put"))
    return df.withColumn("edits", F.array(one(F.floor(n / 3), F.lit(0), F.lit(" (see also note 17) ")), one(F.floor(n / 2), F.lit(23), F.lit("")), one(F.greatest(n - 8, F.lit(0)), F.lit(40), F.lit("'ll end here."))))
