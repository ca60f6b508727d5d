"""Near-duplicate classes by consistent weighted sampling.

A document is a weighted set of shingles of five normalised words: 1 + ln(times in the document), multiplied by the mean
inverse document frequency of the five words. Improved consistent weighted sampling draws, for each of a number of
hashes, one shingle of the set so that two sets draw the same one with a probability equal to their weighted Jaccard
similarity. Draws are banded; documents that share a band are candidates, and a link needs a weighted Jaccard
similarity of 0.8 or more, computed from the sets themselves. Classes are the connected components of the links.

Document frequencies cover all rows. They come back to the chunks of documents that asked for their words, see
exchange.py. Equal texts are one node. In a band's group every node is first compared with one of them, then all pairs
in different components; so no link between nodes that share a band is lost, and large groups of copies need about one
comparison per member.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from reachlab.llm import exchange as X
from reachlab.llm.common import cut, release, text_bytes
from reachlab.llm.words import buffers, from_planes, mix, planes, spread, window_hashes, windows_inside, word_hashes

SHINGLE = 5
SIMILARITY = 0.8
BANDS, ROWS = 14, 3
#: Weight of a shingle of words that every document has, against 1 for words of one document only. Large groups of near
#: copies make their own words frequent; with an undamped inverse frequency what copies share would weigh a third of
#: what sets them apart, and copies at 0.8 and more would be lost.
FLOOR = 0.8
_WORD_BYTES = 5
_TABLE = 1 << 16
#: Parts of the shingle space that common weights are summed in; two sets share at most the smaller sum of each part.
PARTS = 32


@dataclass(frozen=True)
class Sets:
    """Weighted sets one after the other: set i has hashes[at[i]:at[i + 1]], ascending."""

    hashes: np.ndarray
    weights: np.ndarray
    at: np.ndarray


@lru_cache(maxsize=2)
def sampler(n: int) -> Sampler:
    return Sampler(n)


class Sampler:
    """Improved consistent weighted sampling. The random variates of a shingle come from tables, by two times 16 bits of its
    hash: two shingles have all variates in common once in 2^32, also among the many of a long text."""

    def __init__(self, n: int):
        rng = np.random.Generator(np.random.PCG64(7))
        self.r = rng.gamma(2.0, 1.0, (n, _TABLE)).astype(np.float32)
        self.c = np.log(rng.gamma(2.0, 1.0, (n, _TABLE))).astype(np.float32)
        self.beta = rng.random((n, _TABLE), np.float32)
        self.factors = rng.integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1)

    def draw(self, sets: Sets) -> np.ndarray:
        """A number for each set (rows) and each hash (columns); equal numbers mean equal draws. No set is empty."""
        starts, sizes = sets.at[:-1], np.diff(sets.at)
        log_weight = np.log(sets.weights)
        out = np.empty((len(starts), len(self.r)), np.uint64)
        for k, factor in enumerate(self.factors):
            mixed = sets.hashes * factor
            cell, other = mixed >> np.uint64(48), mixed >> np.uint64(32) & np.uint64(_TABLE - 1)
            r, beta = self.r[k][cell], self.beta[k][cell]
            step = np.floor(log_weight / r + beta)
            order = self.c[k][other] - r * (step - beta + np.float32(1))
            least = np.minimum.reduceat(order, starts)
            hits = np.flatnonzero(order == np.repeat(least, sizes))
            owner = np.searchsorted(sets.at, hits, "right") - 1
            # ties: the smallest hash, so that the choice depends on the set alone
            first = hits[np.concatenate(([True], owner[1:] != owner[:-1]))]
            out[:, k] = mix(sets.hashes[first] + step[first].astype(np.int64).view(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
        return out


def bands_of(draws: np.ndarray, bands: int, rows: int) -> np.ndarray:
    out = np.empty((len(draws), bands), np.uint64)
    for b in range(bands):
        h = np.full(len(draws), b + 1, np.uint64)
        for k in range(b * rows, (b + 1) * rows):
            h = mix(h * np.uint64(0x9E3779B97F4A7C15) + draws[:, k])
        out[:, b] = h
    return out.view(np.int64)


class _Chunk:
    def __init__(self, docs: pa.Table):
        self.raw, self.at = spread(*buffers(docs["text"]))
        self.words, _, _, self.first = word_hashes(self.raw, self.at, plain=True)
        self.ranked, self.order, self.begins = X.distinct(self.words)

    def in_documents(self) -> np.ndarray:
        """In how many of the chunk's documents each distinct word is."""
        doc = np.repeat(np.arange(len(self.first) - 1), np.diff(self.first))[self.order]
        word = np.repeat(np.arange(len(self.ranked)), np.diff(self.begins, append=len(self.order)))
        pair = np.unique(word * np.int64(len(self.first)) + doc)
        return np.bincount(pair // len(self.first), minlength=len(self.ranked)).astype("<u4")

    def sets(self, idf: np.ndarray, shingle: int) -> Sets:
        """idf per distinct word. A document of fewer words than a shingle is one shingle of all of them."""
        per_word = np.empty(len(self.words), np.float32)
        per_word[self.order] = np.repeat(idf, np.diff(self.begins, append=len(self.order)))
        total = np.concatenate(([0.0], np.cumsum(per_word, dtype=np.float64)))
        at, _ = windows_inside(self.first, shingle)
        all_hashes = window_hashes(self.words, shingle)
        mean = ((total[shingle:] - total[:-shingle]) / shingle).astype(np.float32) if len(self.words) >= shingle else np.empty(0, np.float32)
        hashes, weights, bounds = [], [], [0]
        first = self.first.tolist()
        for low, high in zip(first[:-1], first[1:], strict=True):
            n = high - low
            if n >= shingle:
                h, where, times = np.unique(all_hashes[low : high - shingle + 1], return_index=True, return_counts=True)
                w = mean[low : high - shingle + 1][where] * (1 + np.log(times))
            elif n:
                h = mix(np.add.reduce(self.words[low:high] * (np.arange(n, dtype=np.uint64) * np.uint64(2) + np.uint64(n * 64 + 1)), keepdims=True))
                w = per_word[low:high].mean(keepdims=True)
            else:
                h, w = np.empty(0, np.uint64), np.empty(0, np.float32)
            # as they are compared and sampled alike
            hashes.append(h)
            weights.append(w.astype(np.float16).astype(np.float32))
            bounds.append(bounds[-1] + len(h))
        cat = lambda xs, d: np.concatenate(xs) if xs else np.empty(0, d)
        return Sets(cat(hashes, np.uint64), cat(weights, np.float32), np.asarray(bounds))


def weighted_jaccard(a: tuple[np.ndarray, np.ndarray], b: tuple[np.ndarray, np.ndarray]) -> float:
    _, in_a, in_b = np.intersect1d(a[0], b[0], assume_unique=True, return_indices=True)
    least = float(np.minimum(a[1][in_a], b[1][in_b]).sum())
    return least / (float(a[1].sum()) + float(b[1].sum()) - least)


def pack_set(hashes: np.ndarray, weights: np.ndarray) -> bytes:
    """Six bytes a shingle: the upper half of its hash, ascending, and its weight."""
    return (hashes >> np.uint64(32)).astype("<u4").tobytes() + planes(weights.astype("<f2"))


def unpack_set(raw: bytes) -> tuple[np.ndarray, np.ndarray]:
    n = len(raw) // 6
    hashes, weights = np.frombuffer(raw, "<u4", n), from_planes(raw[4 * n :], "<f2").astype(np.float32)
    if n and (hashes[1:] == hashes[:-1]).any():
        kept, where = np.unique(hashes, return_inverse=True)
        return kept, np.bincount(where, weights).astype(np.float32)
    return hashes, weights


def _df_code(group: np.ndarray, row: np.ndarray, notes: list[bytes]) -> np.ndarray:
    """A document frequency as a byte: eight steps for each doubling."""
    own = np.concatenate([from_planes(n, "<u4") for n in notes])
    return np.minimum(255, np.rint(8 * np.log2(np.bincount(group, weights=own)))).astype(np.uint8)[group]


def _read_bytes(raw: bytes, n: int) -> np.ndarray:
    return np.frombuffer(raw, np.uint8, n)


def common_weight(sets: DataFrame) -> DataFrame:
    """(node, weight, common, parts): common is the weight of a set's shingles that another of the sets has, too, parts
    the same by the last bits of the shingle. The sets are dealt into chunks again, which ask about 32 bits of each."""
    n = sets.count()
    n_bytes = sets.agg(F.sum(F.length("members"))).first()[0] or 0
    plan = X.plan_for(n_bytes, 1 / 6)
    dealt = sets.withColumn("chunk", F.pmod(F.xxhash64("node"), F.lit(plan.chunks)))

    def shingles(table: pa.Table) -> tuple:
        parts = [unpack_set(x) for x in table["members"].to_pylist()]
        hashes = np.concatenate([h for h, _ in parts]).astype(np.uint64) << np.uint64(32)
        return parts, hashes, X.distinct(hashes)

    def ask(table: pa.Table) -> pa.Table:
        _, _, (ranked, order, begins) = shingles(table)
        several = np.diff(begins, append=len(order)) > 1
        return X.ask(table["chunk"][0].as_py(), ranked, several, plan, 4, X.pack_bits)

    def answer(asked: pa.Table) -> pa.Table:
        def judge(group: np.ndarray, row: np.ndarray, notes: list[bytes]) -> np.ndarray:
            sizes = np.bincount(row, minlength=len(notes))
            several = np.concatenate([X.read_bits(x, s) for x, s in zip(notes, sizes, strict=True)])
            return (np.bincount(group) + np.bincount(group, weights=several) > 1)[group]

        return X.answer(asked, 4, judge, X.pack_bits)

    schema = pa.schema([("node", pa.int64()), ("weight", pa.float64()), ("common", pa.float64()), ("parts", pa.list_(pa.float32()))])

    def weigh(table: pa.Table, answers: pa.Table) -> pa.Table:
        if not len(table):
            return schema.empty_table()
        parts, hashes, (ranked, order, begins) = shingles(table)
        flags = np.empty(len(hashes), bool)
        flags[order] = np.repeat(X.read_answers(answers, ranked, plan, X.read_bits, "bool"), np.diff(begins, append=len(order)))
        weights = np.concatenate([w for _, w in parts]).astype(np.float64) * flags
        sizes = np.array([len(h) for h, _ in parts])
        at = np.cumsum(sizes) - sizes
        cell = np.repeat(np.arange(len(parts)), sizes) * PARTS + ((hashes >> np.uint64(32)) % np.uint64(PARTS)).astype(np.int64)
        sums = np.bincount(cell, weights, len(parts) * PARTS)
        # rounded up, as they bound from above
        return pa.table([table["node"], table["weight"], np.add.reduceat(weights, at), list(np.nextafter(sums.astype(np.float32), np.float32(np.inf)).reshape(-1, PARTS))], schema=schema)

    if not n:
        return sets.select("node", "weight", F.col("weight").alias("common"), F.array().cast("array<float>").alias("parts"))
    asked = dealt.groupBy("chunk").applyInArrow(ask, X.ASKED).groupBy("bucket").applyInArrow(answer, X.ANSWERED)
    return dealt.groupBy("chunk").cogroup(asked.groupBy("chunk")).applyInArrow(weigh, "node bigint, weight double, common double, parts array<float>")


def components(nodes: DataFrame, links: DataFrame) -> DataFrame:
    """(node, class_id) for each node: the smallest node it is linked to, by whatever way. links: a, b. Labels are
    taken over from neighbours and from the label's own label, so that chains halve; every round is written down."""
    both = links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).distinct()
    both = cut(both)
    labels = both.groupBy(F.col("a").alias("node")).agg(F.least(F.min("b"), F.first("a")).alias("label"))
    labels = cut(labels)
    while True:
        near = both.join(labels.select(F.col("node").alias("b"), "label"), "b").groupBy(F.col("a").alias("node")).agg(F.min("label").alias("near"))
        jump = labels.select(F.col("node").alias("label"), F.col("label").alias("far"))
        new = cut(labels.join(near, "node").join(jump, "label", "left").select("node", F.least("label", "near", F.coalesce("far", "label")).alias("label"), (F.least("near", F.coalesce("far", "label")) < F.col("label")).alias("moved")))
        labels = new.select("node", "label")
        if not new.where("moved").limit(1).count():
            break
    return nodes.join(labels, "node", "left").select("node", F.coalesce("label", "node").alias("class_id"))


def near_duplicates(df: DataFrame, id_col: str = "doc_id", text_col: str = "text", similarity: float = SIMILARITY, shingle: int = SHINGLE, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """(doc_id, class_id) for each row: class_id is the smallest id of the row's class.

    Links are texts whose sets are similar; classes are what links connect. Words are lower-cased runs of letters and
    digits; in scripts without spaces every character is a word. Equal texts are of one class, two empty ones too; a null
    text is a class of its own. Texts without a letter or digit
    are like only what equals them. Ids are integers; rows that repeat an id share a class if their texts do. Only id
    and text are read; an empty table gives no rows.
    """
    n_docs = df.count()
    plan = X.plan_for(text_bytes(df, text_col), 0.06)
    scale = 1 / (8 * np.log2(max(2, n_docs)))
    chunks = cut(X.packed_chunks(df.select(F.col(id_col).cast("bigint").alias("doc_id"), F.col(text_col).alias("text"))))

    def ask_words(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for chunk, table in X.unpacked(batches):
            c = _Chunk(table)
            yield from X.ask(chunk, c.ranked, c.in_documents(), plan, _WORD_BYTES, planes).to_batches()
            del c, table
        release()

    def answer_words(asked: pa.Table) -> pa.Table:
        return X.answer(asked, _WORD_BYTES, _df_code, lambda x: x.tobytes())

    def sets_of(table: pa.Table, answers: pa.Table) -> Sets:
        c = _Chunk(table)
        code = X.read_answers(answers, c.ranked, plan, _read_bytes, "uint8")
        return c.sets((FLOOR + (1 - FLOOR) * np.clip(1 - code * scale, 0, 1)).astype(np.float32), shingle)

    sign_schema = pa.schema([("doc_id", pa.int64()), ("chunk", pa.int64()), ("text_key", pa.binary()), ("bands", pa.list_(pa.int64()))])

    def sign(packed: pa.Table, answers: pa.Table) -> pa.Table:
        found_tables = []
        for chunk, table in X.unpacked(packed.to_batches()):
            texts = table["text"]
            raw, at = buffers(texts)
            data = memoryview(raw.tobytes())
            keys = [hashlib.blake2b(data[a:b], digest_size=16).digest() if v else None for a, b, v in zip(at[:-1].tolist(), at[1:].tolist(), texts.combine_chunks().is_valid().to_pylist(), strict=True)]
            s = sets_of(table, answers)
            full = np.flatnonzero(np.diff(s.at))
            found: list = [None] * len(table)
            if len(full):
                values = bands_of(sampler(bands * rows).draw(Sets(s.hashes, s.weights, np.append(s.at[full], s.at[-1]))), bands, rows)
                for k, v in zip(full.tolist(), values.tolist(), strict=True):
                    found[k] = v
            found_tables.append(pa.table([table["doc_id"], [chunk] * len(table), keys, found], schema=sign_schema))
        release()
        return pa.concat_tables(found_tables) if found_tables else sign_schema.empty_table()

    answers = cut(chunks.mapInArrow(ask_words, X.ASKED).groupBy("bucket").applyInArrow(answer_words, X.ANSWERED))
    signed = cut(chunks.groupBy("chunk").cogroup(answers.groupBy("chunk")).applyInArrow(sign, "doc_id bigint, chunk bigint, text_key binary, bands array<bigint>"))
    # one node per text: the smallest id that has it
    nodes = cut(signed.where(F.col("text_key").isNotNull() & F.col("doc_id").isNotNull()).groupBy("text_key").agg(F.min("doc_id").alias("node"), F.min_by("chunk", "doc_id").alias("chunk"), F.first("bands").alias("bands")))
    members = nodes.select("node", "chunk", F.posexplode("bands").alias("band", "value"))
    shared = cut(members.groupBy("band", "value").agg(F.count("*").alias("n")).where("n > 1").drop("n"))
    grouped = cut(members.join(shared, ["band", "value"]))
    wanted = grouped.select(F.col("node").alias("doc_id"), "chunk").distinct()

    set_schema = pa.schema([("node", pa.int64()), ("weight", pa.float64()), ("members", pa.binary())])

    def sets_for(packed: pa.Table, answers: pa.Table) -> pa.Table:
        """The packed sets of the wanted documents of a chunk; answers with doc_id name these."""
        is_answer = np.asarray(answers["doc_id"].is_null().combine_chunks(), dtype=bool) if len(answers) else np.empty(0, bool)
        want = set(answers.filter(pa.array(~is_answer))["doc_id"].to_pylist())
        out, seen = [], set()
        for _, table in X.unpacked(packed.to_batches()) if want else ():
            s = sets_of(table, answers.filter(pa.array(is_answer)))
            for k, d in enumerate(table["doc_id"].to_pylist()):
                if d in want and d not in seen and s.at[k + 1] > s.at[k]:
                    seen.add(d)
                    part = slice(s.at[k], s.at[k + 1])
                    out.append((d, float(s.weights[part].sum(dtype=np.float64)), pack_set(s.hashes[part], s.weights[part])))
        release()
        return pa.table([list(x) for x in zip(*out, strict=True)], schema=set_schema) if out else set_schema.empty_table()

    asked = answers.withColumn("doc_id", F.lit(None).cast("bigint")).unionByName(wanted, allowMissingColumns=True)
    sets = cut(chunks.groupBy("chunk").cogroup(asked.groupBy("chunk")).applyInArrow(sets_for, "node bigint, weight double, members binary"))
    # A link needs enough weight on shingles that other nodes have too. Copies of one text that were each changed in
    # many places of their own fall out here, before they are paired.
    common = cut(common_weight(sets))
    able = common.where(F.col("common") >= (similarity - 1e-4) * F.col("weight")).drop("parts")
    grouped = grouped.select("node", "band", "value").join(able, "node")
    # both written down before they meet, so that nothing but the join is in its stage: a hot group's members are then
    # split over tasks (adaptive skew join), each with the group's one head
    grouped = cut(grouped)
    heads = cut(grouped.groupBy("band", "value").agg(F.min_by("node", F.struct(-F.col("common") / F.col("weight"), F.col("node"))).alias("head"), F.count("*").alias("n")).where("n > 1").drop("n"))
    grouped = cut(grouped.join(heads, ["band", "value"]))

    def may_link(a: str, b: str) -> Column:
        """Whether two nodes can be similar by their weights: all they have in common is at most what each shares at all."""
        least = (similarity - 1e-4) / (1 + similarity) * (F.col(f"weight_{a}") + F.col(f"weight_{b}"))
        return F.least(f"common_{a}", f"common_{b}") >= least

    def verify(pairs: DataFrame) -> DataFrame:
        """Pairs whose sets are similar."""
        full = pairs.join(sets.select(F.col("node").alias("b"), F.col("members").alias("set_b")), "b").join(sets.select(F.col("node").alias("a"), F.col("members").alias("set_a")), "a")

        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            last: tuple = (None, None)
            for x in batches:
                keep = []
                for k in range(len(x)):
                    raw = x["set_a"][k].as_py()
                    if raw != last[0]:
                        last = (raw, unpack_set(raw))
                    keep.append(weighted_jaccard(last[1], unpack_set(x["set_b"][k].as_py())) >= similarity)
                yield x.filter(pa.array(keep, pa.bool_())).select(["a", "b"])

        return full.select("a", "b", "set_a", "set_b").mapInArrow(run, "a bigint, b bigint")

    own = grouped.where("node != head").select(F.col("head").alias("a"), F.col("node").alias("b"), F.col("weight").alias("weight_b"), F.col("common").alias("common_b")).distinct()
    of_head = able.select(F.col("node").alias("a"), F.col("weight").alias("weight_a"), F.col("common").alias("common_a"))
    first = cut(own.join(of_head, (own["a"] == of_head["a"]) & may_link("a", "b")).select(F.least(own["a"], "b").alias("a"), F.greatest(own["a"], "b").alias("b")).distinct())
    links = cut(verify(first))
    every = nodes.select("node")
    classes = cut(components(every, links))
    held = cut(grouped.join(classes, "node").select("band", "value", "node", "class_id", "weight", "common"))
    # a group can only hold an unknown link where it holds more than one component
    mixed = cut(held.groupBy("band", "value").agg((F.min("class_id") != F.max("class_id")).alias("mixed")).where("mixed").drop("mixed"))
    held = held.join(mixed, ["band", "value"]).join(common.select("node", "parts"), "node")
    one, two = (held.select("band", "value", *[F.col(c).alias(n if c == "node" else f"{c.removesuffix('_id')}_{n}") for c in ("node", "class_id", "weight", "common", "parts")]) for n in ("a", "b"))
    most = sum((F.least(F.get("parts_a", F.lit(k)), F.get("parts_b", F.lit(k))).cast("double") for k in range(1, PARTS)), F.least(F.get("parts_a", F.lit(0)), F.get("parts_b", F.lit(0))).cast("double"))
    enough = most * (1 + similarity) >= (similarity - 1e-4) * (F.col("weight_a") + F.col("weight_b"))
    meet = (one["band"] == two["band"]) & (one["value"] == two["value"]) & (F.col("a") < F.col("b")) & (F.col("class_a") != F.col("class_b")) & may_link("a", "b") & enough
    second = one.join(two, meet).select("a", "b").distinct().join(first, ["a", "b"], "left_anti")
    more = cut(verify(second))
    links = links.unionByName(more)
    if more.limit(1).count():
        classes = cut(components(every, links))
    by_text = nodes.select("text_key", "node").join(classes, "node").select("text_key", "class_id")
    return signed.join(by_text, "text_key", "left").select("doc_id", F.coalesce("class_id", "doc_id").alias("class_id"))


#: Ids of dropped rows that a broadcast may hold (16 MB); beyond it the rows are joined in a shuffle.
BROADCAST_IDS = 2_000_000


def one_of_each(df: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows whose id is the smallest of their near-duplicate class, all columns as they are.

    Rows with a null id stay. Rows that share an id stay if the id is the smallest of the class of any of them; of those
    whose text is equal too, one stays.
    """
    found = cut(near_duplicates(df, id_col, text_col).where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.max(F.col("doc_id") == F.col("class_id")).alias("stays"), (F.count("*") > 1).alias("shared")))
    gone = found.where("NOT stays").select(F.col("doc_id").alias(id_col))
    small = gone.count() <= BROADCAST_IDS
    kept = df.join(F.broadcast(gone) if small else gone, id_col, "left_anti").select(df.columns)
    shared = found.where("shared AND stays").select(F.col("doc_id").alias(id_col))
    if not shared.limit(1).count():
        return kept
    twice = kept.join(shared, id_col, "left_semi").select(df.columns).dropDuplicates([id_col, text_col])
    return kept.join(shared, id_col, "left_anti").select(df.columns).unionByName(twice)
