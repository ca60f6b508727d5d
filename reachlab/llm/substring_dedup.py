"""Exact substring deduplication by fixed-block anchors.

Every document is cut into non-overlapping reference blocks of 7 words. Each window of 13 words that occurs twice holds a
whole reference block of either document, so probing the index of blocks with every rolling window of 7 words finds an
anchor in every repeat. Blocks and probes meet by their hashes; an anchor counts where its words occur in at least two
documents and are a block of one. From the anchors hits grow over all windows of 13 words that hold one, as long as
their words are those of another document's window; runs of such windows are the maximal exact repeats. Words are
compared by a 96-bit cryptographic digest of the window's own bytes, so that no text goes by an accident of hashing:
among 10^12 windows the odds of a single false match are 10^-5. A window is removed where a document with a smaller id
holds it too. The texts are dealt into chunks and written down first, so that every step, and a step that runs again,
sees the same chunks.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from reachlab.llm import exchange as X
from reachlab.llm.common import cut, release, text_bytes
from reachlab.llm.words import buffers, from_planes, planes, window_hashes, windows_inside, word_hashes

WINDOW = 13
#: Words of a block: a window of 2 * 7 - 1 words always holds a whole one.
BLOCK = 7
#: Bytes of a block's hash and of the first half of a window's digest, besides the bits that their bucket stands for.
PROBE_BYTES, WINDOW_BYTES = 4, 8


class _Chunk:
    """The words of a chunk's documents and their probes."""

    def __init__(self, docs: pa.Table, block: int):
        self.raw, self.at = buffers(docs["text"])
        self.words, self.starts, self.ends, self.first = word_hashes(self.raw, self.at)
        self.n = len(docs)
        self.probe_at, self.probe_doc = windows_inside(self.first, block)
        self.probes = window_hashes(self.words, block)[self.probe_at]
        self.ranked, self.order, self.begins = X.distinct(self.probes)
        self.block = block

    def notes(self, ids: np.ndarray, known: np.ndarray) -> np.ndarray:
        """Per distinct probe: 1 if it is a block of a document, 2 if two documents of the chunk hold it."""
        is_block = ((self.probe_at - self.first[:-1][self.probe_doc]) % self.block == 0)[self.order]
        doc = self.probe_doc[self.order]
        if not len(self.ranked):
            return np.empty(0, np.uint8)
        several = np.maximum.reduceat(doc, self.begins) != np.minimum.reduceat(doc, self.begins)
        return np.logical_or.reduceat(is_block, self.begins) + np.uint8(2) * several

    def digests(self, at: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
        """64 and 32 bits of a digest of each window's words, joined by single spaces."""
        if not len(at):
            return np.empty(0, np.uint64), np.empty(0, np.uint32)
        sizes = self.ends - self.starts
        begin = np.cumsum(sizes + 1) - sizes - 1
        joined = np.full(int(begin[-1] + sizes[-1] + 1), 32, np.uint8)
        place = _places(self.starts, sizes)
        joined[np.repeat(begin - self.starts, sizes) + place] = self.raw[place]
        data = memoryview(joined.tobytes())
        low, high = begin[at].tolist(), (begin[at + window - 1] + sizes[at + window - 1]).tolist()
        made = b"".join([hashlib.blake2b(data[a:b], digest_size=12).digest() for a, b in zip(low, high, strict=True)])
        raw = np.frombuffer(made, np.uint8).reshape(-1, 12)
        return raw[:, :8].copy().view("<u8").ravel(), raw[:, 8:].copy().view("<u4").ravel()

    def around(self, anchors: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray]:
        """Hashes of the windows that hold an anchor (a flag per distinct probe): their first words, their documents."""
        sizes = np.diff(self.begins, append=len(self.order))
        hit = np.zeros(len(self.words) + 1, np.int64)
        hit[self.probe_at[self.order[np.repeat(anchors, sizes)]] + 1] = 1
        total = np.cumsum(hit)
        at, doc = windows_inside(self.first, window)
        held = total[at + window - self.block + 1] > total[at]
        return at[held], doc[held]


def _places(starts: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """starts[0], starts[0] + 1, ..., sizes[0] of them, then starts[1], ..."""
    ends = np.cumsum(sizes)
    return np.arange(ends[-1]) + np.repeat(starts - ends + sizes, sizes)


def _pack_notes(x: np.ndarray) -> bytes:
    return np.packbits(x & 1).tobytes() + np.packbits(x >> 1).tobytes()


def _anchored(group: np.ndarray, row: np.ndarray, notes: list[bytes]) -> np.ndarray:
    sizes = np.bincount(row, minlength=len(notes))
    is_block = np.concatenate([X.read_bits(n[: len(n) // 2], s) for n, s in zip(notes, sizes, strict=True)])
    several = np.concatenate([X.read_bits(n[len(n) // 2 :], s) for n, s in zip(notes, sizes, strict=True)])
    held = np.bincount(group) + np.bincount(group, weights=several)
    return ((held > 1) & (np.bincount(group, weights=is_block) > 0))[group]


#: What a chunk says of a window: the smallest id that has it, and the rest of its digest.
_WINDOW = np.dtype([("id", "<i8"), ("rest", "<u4")])


def _pack_windows(x: np.ndarray) -> bytes:
    return planes(np.ascontiguousarray(x["id"])) + planes(np.ascontiguousarray(x["rest"]))


def _earlier(group: np.ndarray, row: np.ndarray, notes: list[bytes]) -> np.ndarray:
    """Whether another chunk holds the window in a document with a smaller id than all in this one; group tells the first 64
    bits of the digests apart."""
    ids = np.concatenate([from_planes(n[: len(n) // 12 * 8], "<i8") for n in notes])
    second = np.concatenate([from_planes(n[len(n) // 12 * 8 :], "<u4") for n in notes]).astype(np.int64)
    order = np.lexsort((ids, second, group))
    begins = np.concatenate(([True], (np.diff(group[order]) != 0) | (np.diff(second[order]) != 0)))
    least = ids[order][np.flatnonzero(begins)][np.cumsum(begins) - 1]
    out = np.empty(len(ids), bool)
    out[order] = least < ids[order]
    return out


def dedup_substrings(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", window: int = WINDOW, block: int = BLOCK, keep_text: bool = False) -> DataFrame:
    """One row per row: n_words, n_removed, kept_sha256 of the kept words joined by single spaces (keep_text: also them).

    Words are runs of anything but ASCII white space, unchanged. Null text has none; a document of fewer words than a
    window loses none. Repeats within a document, among rows with the same id, and of rows whose id is null stay, as
    no smaller id holds them. Only id and text are read. Ids are integers.
    """
    if 2 * block - 1 > window:
        raise ValueError(f"blocks of {block} words don't anchor windows of {window}")
    plan = X.plan_for(text_bytes(df, text_col), 0.17)
    chunks = cut(X.packed_chunks(df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text"))))
    last = np.iinfo(np.int64).max

    def ids_of(table: pa.Table) -> tuple[np.ndarray, np.ndarray]:
        column = table["doc_id"].combine_chunks()
        return np.asarray(column.fill_null(last)), np.asarray(column.is_valid())

    def ask_probes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk, table in X.unpacked(batches):
            c = _Chunk(table, block)
            yield from X.ask(chunk, c.ranked, c.notes(*ids_of(table)), plan, PROBE_BYTES, _pack_notes).to_batches()
            del c, table
        release()

    def answer_probes(asked: pa.Table) -> pa.Table:
        return X.answer(asked, PROBE_BYTES, _anchored, X.pack_bits)

    def candidates(table: pa.Table, anchors: pa.Table) -> tuple:
        """The chunk, its windows around anchors, the distinct ones among them, and the smallest id that has each."""
        c = _Chunk(table, block)
        at, doc = c.around(X.read_answers(anchors, c.ranked, plan, X.read_bits, "bool"), window)
        one, two = c.digests(at, window)
        order = np.lexsort((two, one))
        begins = np.flatnonzero(np.concatenate(([True], (np.diff(one[order]) != 0) | (np.diff(two[order]) != 0)))) if len(order) else np.empty(0, np.int64)
        ids = ids_of(table)[0]
        least = np.minimum.reduceat(ids[doc][order], begins) if len(begins) else np.empty(0, np.int64)
        return c, at, doc, ids, one[order][begins], two[order][begins], order, begins, least

    def ask_windows(packed: pa.Table, anchors: pa.Table) -> pa.Table:
        out = [X._ASKED.empty_table()]
        for chunk, table in X.unpacked(packed.to_batches()):
            *_, one, two, _, _, least = candidates(table, anchors)
            about = np.empty(len(least), _WINDOW)
            about["id"], about["rest"] = least, two
            out.append(X.ask(chunk, one, about, plan, WINDOW_BYTES, _pack_windows))
        release()
        return pa.concat_tables(out)

    def answer_windows(asked: pa.Table) -> pa.Table:
        return X.answer(asked, WINDOW_BYTES, _earlier, X.pack_bits)

    out_schema = T.StructType([T.StructField("doc_id", T.LongType()), T.StructField("n_words", T.LongType()), T.StructField("n_removed", T.LongType()), T.StructField("kept_sha256", T.StringType())] + [T.StructField("text", T.StringType())] * keep_text)

    fields = [("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("kept_sha256", pa.string())] + [("text", pa.string())] * keep_text

    def remove(packed: pa.Table, answers: pa.Table) -> pa.Table:
        out = [pa.schema(fields).empty_table()] + [removed(table, answers) for _, table in X.unpacked(packed.to_batches())]
        release()
        return pa.concat_tables(out)

    def removed(table: pa.Table, answers: pa.Table) -> pa.Table:
        second = np.asarray(answers["second"].combine_chunks(), dtype=bool) if len(answers) else np.empty(0, bool)
        c, at, doc, ids, ranked, _, order, begins, least = candidates(table, answers.filter(pa.array(~second)))
        gone = np.zeros(len(c.words) + 1, np.int64)
        if len(ranked):
            before = X.read_answers(answers.filter(pa.array(second)), ranked, plan, X.read_bits, "bool")
            sizes = np.diff(begins, append=len(order))
            mine = ids[doc][order]
            drop = order[np.repeat(before, sizes) | (mine > np.repeat(least, sizes))]
            drop = drop[ids_of(table)[1][doc[drop]]]
            np.add.at(gone, at[drop], 1)
            np.add.at(gone, at[drop] + window, -1)
        stays = np.cumsum(gone)[:-1] == 0
        raw = memoryview(c.raw.tobytes())
        starts, ends = c.starts.tolist(), c.ends.tolist()
        digests, texts, n_removed = [], [], []
        first = c.first.tolist()
        kept_before = np.concatenate(([0], np.cumsum(stays)))
        for k in range(c.n):
            low, high = first[k], first[k + 1]
            n_kept = int(kept_before[high] - kept_before[low])
            which = range(low, high) if n_kept == high - low else (np.flatnonzero(stays[low:high]) + low).tolist()
            kept = b" ".join([raw[starts[w] : ends[w]] for w in which])
            digests.append(hashlib.sha256(kept).hexdigest())
            n_removed.append(high - low - n_kept)
            if keep_text:
                texts.append(kept.decode("utf-8", "replace"))
        return pa.table([table["doc_id"].combine_chunks(), np.diff(c.first), pa.array(n_removed, pa.int64()), digests] + [texts] * keep_text, schema=pa.schema(fields))

    first = cut(chunks.mapInArrow(ask_probes, X.ASKED).groupBy("bucket").applyInArrow(answer_probes, X.ANSWERED))
    second = chunks.groupBy("chunk").cogroup(first.groupBy("chunk")).applyInArrow(ask_windows, X.ASKED).groupBy("bucket").applyInArrow(answer_windows, X.ANSWERED)
    both = first.withColumn("second", F.lit(False)).unionByName(second.withColumn("second", F.lit(True)))
    return chunks.groupBy("chunk").cogroup(both.groupBy("chunk")).applyInArrow(remove, out_schema)
