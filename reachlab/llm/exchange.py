"""Asking about hashes in bulk.

Documents are dealt into chunks of some megabytes. A chunk asks about its distinct 64-bit hashes: sorted, cut into
buckets by their top bits, and packed, a few bytes a hash, into one row per bucket. The task that owns a bucket sees what
all chunks sent for it, and answers each chunk with a few bits per hash, in the order they were asked. Thus what is
shuffled is a small multiple of the number of hashes, no row is per hash, a hash that occurs everywhere is one entry
per chunk, and both chunks and buckets grow in number, not in size, with the input.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from reachlab.llm.common import release
from reachlab.llm.words import buffers

#: UTF-8 bytes in a chunk, and expected hashes in a bucket.
CHUNK_BYTES = 6 << 20
BUCKET_HASHES = 3_000_000

ASKED = "bucket bigint, chunk bigint, hashes binary, notes binary"
ANSWERED = "chunk bigint, bucket bigint, answers binary"
_ANSWERED = pa.schema([("chunk", pa.int64()), ("bucket", pa.int64()), ("answers", pa.binary())])
_ASKED = pa.schema([("bucket", pa.int64()), ("chunk", pa.int64()), ("hashes", pa.binary()), ("notes", pa.binary())])


@dataclass(frozen=True)
class Plan:
    chunks: int
    bits: int

    @property
    def buckets(self) -> int:
        return 1 << self.bits


def plan_for(n_bytes: int, hashes_per_byte: float) -> Plan:
    hashes = n_bytes * hashes_per_byte
    return Plan(max(1, -(-n_bytes // CHUNK_BYTES)), max(0, int(np.ceil(np.log2(max(1.0, hashes / BUCKET_HASHES))))))


PACKED = "chunk bigint, ids binary, ends binary, valid binary, texts binary, size bigint"
_PACKED = pa.schema([("chunk", pa.int64()), ("ids", pa.binary()), ("ends", pa.binary()), ("valid", pa.binary()), ("texts", pa.binary()), ("size", pa.int64())])


def packed_chunks(df: DataFrame) -> DataFrame:
    """(doc_id, text) rows as read, a chunk to a row: ids, ends of texts, which are not null, and the compressed texts.
    Whoever needs chunks to stay the same in several jobs writes them down."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, made = TaskContext.get().partitionId() << 32, 0
        for b in batches:
            low = 0
            raw, at = buffers(b.column("text"))
            while low < len(b):
                high = min(len(b), max(low + 1, int(np.searchsorted(at, at[low] + CHUNK_BYTES, "right")) - 1))
                data = raw[at[low] : at[high]].tobytes()
                part = b.slice(low, high - low)
                ids = part.column("doc_id")
                valid = np.stack([np.asarray(ids.is_valid()), np.asarray(part.column("text").is_valid())])
                yield pa.record_batch(
                    [[first + made], [np.asarray(ids.fill_null(0)).astype("<i8").tobytes()], [(at[low + 1 : high + 1] - at[low]).astype("<i8").tobytes()], [np.packbits(valid, axis=1).tobytes()], [pa.compress(data, "zstd", asbytes=True) if data else b""], [len(data)]],
                    schema=_PACKED,
                )
                low, made = high, made + 1

    return df.select("doc_id", "text").mapInArrow(run, PACKED)


def unpacked(batches: Iterable[pa.RecordBatch]) -> Iterator[tuple[int, pa.Table]]:
    """(chunk, table of doc_id and text) for each packed row."""
    for b in batches:
        for row in b.to_pylist():
            ids, ends = np.frombuffer(row["ids"], "<i8"), np.frombuffer(row["ends"], "<i8")
            n = len(ids)
            valid = np.unpackbits(np.frombuffer(row["valid"], np.uint8).reshape(2, -1), axis=1, count=n).astype(bool)
            data = pa.decompress(row["texts"], row["size"], "zstd", asbytes=True) if row["size"] else b""
            offsets = pa.py_buffer(np.concatenate(([0], ends)).astype("<i8").tobytes())
            mask = pa.py_buffer(np.packbits(valid[1], bitorder="little").tobytes())
            texts = pa.LargeBinaryArray.from_buffers(pa.large_binary(), n, [mask, offsets, pa.py_buffer(data)])
            yield row["chunk"], pa.table({"doc_id": pa.array(ids, mask=~valid[0]), "text": texts}).combine_chunks()


def distinct(hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Sorted distinct hashes, the order that sorts, and where each distinct one begins in that order."""
    order = np.argsort(hashes)
    ranked = hashes[order]
    begins = np.flatnonzero(np.concatenate(([True], ranked[1:] != ranked[:-1]))) if len(ranked) else np.empty(0, np.int64)
    return ranked[begins], order, begins


def bucket_bounds(ranked: np.ndarray, plan: Plan) -> np.ndarray:
    edges = (np.arange(1, plan.buckets, dtype=np.uint64) << np.uint64(64 - plan.bits)) if plan.bits else np.empty(0, np.uint64)
    return np.concatenate(([0], np.searchsorted(ranked, edges), [len(ranked)]))


def ask(chunk: int, ranked: np.ndarray, notes: np.ndarray, plan: Plan, width: int, pack: Callable[[np.ndarray], bytes]) -> pa.Table:
    """One row per bucket, with `width` bytes of each hash after the bucket's bits, and its packed notes."""
    bounds = bucket_bounds(ranked, plan)
    short = (ranked << np.uint64(plan.bits)) >> np.uint64(64 - 8 * width)
    raw = np.ascontiguousarray(short).view(np.uint8).reshape(-1, 8)[:, :width]
    full = [b for b in range(plan.buckets) if bounds[b + 1] > bounds[b]]
    return pa.table(
        [full, [chunk] * len(full), [raw[bounds[b] : bounds[b + 1]].tobytes() for b in full], [pack(notes[bounds[b] : bounds[b + 1]]) for b in full]],
        schema=_ASKED,
    )


def unpack(hashes: bytes, width: int) -> np.ndarray:
    raw = np.frombuffer(hashes, np.uint8).reshape(-1, width)
    out = np.zeros((len(raw), 8), np.uint8)
    out[:, :width] = raw
    return out.view(np.uint64).ravel()


def answer(asked: pa.Table, width: int, judge: Callable[[np.ndarray, np.ndarray, list[bytes]], np.ndarray], pack: Callable[[np.ndarray], bytes]) -> pa.Table:
    """judge(group of each entry, number of the row of each entry, notes of the rows) gives a value for each entry."""
    parts = [unpack(h.as_py(), width) for h in asked["hashes"]]
    if not parts:
        return _ANSWERED.empty_table()
    sizes = np.array([len(p) for p in parts])
    _, group = np.unique(np.concatenate(parts), return_inverse=True)
    row = np.repeat(np.arange(len(parts)), sizes)
    values = judge(group, row, [n.as_py() for n in asked["notes"]])
    bounds = np.concatenate(([0], np.cumsum(sizes)))
    out = pa.table([asked["chunk"], asked["bucket"], [pack(values[bounds[k] : bounds[k + 1]]) for k in range(len(parts))]], schema=_ANSWERED)
    del parts, group, row, values
    release()
    return out


def read_answers(answers: pa.Table, ranked: np.ndarray, plan: Plan, read: Callable[[bytes, int], np.ndarray], dtype: str) -> np.ndarray:
    """What was answered for each of the chunk's distinct hashes."""
    bounds = bucket_bounds(ranked, plan)
    out = np.zeros(len(ranked), dtype)
    for bucket, raw in zip(answers["bucket"].to_pylist(), answers["answers"].to_pylist(), strict=True):
        low, high = bounds[bucket], bounds[bucket + 1]
        out[low:high] = read(raw, high - low)
    return out


def pack_bits(x: np.ndarray) -> bytes:
    return np.packbits(x.astype(bool)).tobytes()


def read_bits(raw: bytes, n: int) -> np.ndarray:
    return np.unpackbits(np.frombuffer(raw, np.uint8), count=n).astype(bool)
