"""The pipeline on a small table, stage by stage against plain versions."""

import random
import re
import zlib

import numpy as np

import corpus_pipeline
from reachlab.llm import decontaminate, language, near_dup, packing, pii


def test_stages(spark, tmp_path):
    words = [f"word{k % 97} the house of king{k % 31}" for k in range(200)]
    rows = [(k, " ".join(words[k : k + 30]) + f" tail{k}", "en", "s") for k in range(0, 100, 10)]
    rows += [(200, rows[2][1], "en", "s"), (201, "12345 67", "en", "s"), (202, None, None, "s"), (203, "mail me at a.b@mail.example.com or 4111111111111111 today my friend", "en", "s")]
    rows += [(204, "before it all the quick brown fox jumps over the lazy dog and runs away after it all", "en", "s")]
    schema = "doc_id bigint, text string, lang string, source string"
    spark.createDataFrame(rows, schema).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(1, "The quick brown fox jumps over the lazy dog, and runs away")], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    first = corpus_pipeline.STAGES[0][1](spark, docs, str(tmp_path))
    assert first.columns == docs.columns and {r.doc_id for r in first.collect()} == {r[0] for r in rows} - {201, 202}
    second = corpus_pipeline.STAGES[1][1](spark, first, str(tmp_path))
    classes = {r.doc_id: r.class_id for r in near_dup.near_duplicates(first).collect()}
    assert {r.doc_id for r in second.collect()} == set(classes.values()) and 200 not in set(classes.values())
    third = corpus_pipeline.STAGES[2][1](spark, second, str(tmp_path))
    assert {r.doc_id for r in third.collect()} == set(classes.values()) - {204}
    fourth = corpus_pipeline.STAGES[3][1](spark, third, str(tmp_path))
    text = fourth.where("doc_id = 203").first().text
    assert "a.b@" not in text and "4111111111111111" not in text and text.startswith("mail me at ")
    out = corpus_pipeline.run(spark, str(tmp_path)).collect()
    want = {(p.doc_id, p.start, p.length, p.ids_crc32) for p in packing.pack_sequences(fourth).collect()}
    assert {r.doc_id for r in out} == {d for d, *_ in want} and sum(r.length for r in out) == sum(n for _, _, n, _ in want)
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language ID", "near-duplicates", "benchmark decontamination", "PII", "packing"]
    assert all(hasattr(m, a) for m, a in ((language, "train"), (decontaminate, "contaminated"), (pii, "pseudonymize")))


def plain_pipeline(rows, items):
    """What the pipeline keeps, by plain Python: letters, equal shingle sets at 0.8, items as substrings, card numbers."""
    from tests.llm.plain import luhn, plain_card, tokens_of

    docs = [r for r in rows if r[1] and any(c.isalpha() for c in r[1])]
    normal = lambda t: re.sub(r"[\W_]+", " ", t.lower()).strip()
    shingles = {d: {tuple(w[k : k + 5]) for k in range(max(1, len(w) - 4))} for d, t, *_ in docs if (w := normal(t).split()) is not None}
    like = lambda a, b: len(shingles[a] & shingles[b]) >= 0.8 * len(shingles[a] | shingles[b])
    group = {d: d for d in shingles}
    changed = True
    while changed:
        changed = False
        for a in group:
            for b in group:
                if group[b] < group[a] and like(a, b):
                    group[a], changed = group[b], True
    docs = [r for r in docs if group[r[0]] == r[0]]
    docs = [r for r in docs if not any(f" {normal(i)} " in f" {normal(r[1])} " for i in items)]
    out = {}
    for d, t, *_ in docs:
        out[d] = tokens_of(re.sub(r"(?<![\w-])[0-9]{16}(?!\w)", lambda m: plain_card(m[0]) if luhn(m[0]) else m[0], t))
    return out


def test_whole_pipeline_against_plain_python(spark, tmp_path):
    rng = random.Random(21)
    known = [r.text for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("lang = 'en' and length(text) between 300 and 900 and not text rlike '[0-9@]'").orderBy("doc_id").limit(60).collect()]
    base = [t for k, t in enumerate(known) if t not in known[:k]][:40]
    items = ["zebra quilt marble onyx lantern copper violet meadow", "nothing of this is anywhere in the documents at all"]
    rows = [(2 * k, t, "en") for k, t in enumerate(base)]
    rows += [(101 + k, t, "en") for k, t in enumerate(base[:8])]  # exact copies
    for k, t in enumerate(base[8:16]):  # near copies: one word changed
        w = t.split(" ")
        w[len(w) // 2] = "changedword"
        rows.append((201 + k, " ".join(w), "en"))
    rows += [(301 + k, f"{base[20 + k][:100]} {items[0].upper()}! {base[25 + k][:150]}", "en") for k in range(3)]
    rows += [(401, base[30][:200] + " 4111111111111111 " + base[31][:180], "en"), (402, base[32][:200] + " 4111111111111112 and 4111111111111111.", "en")]
    rows += [(501, "12 34 !!", None), (502, None, None), (503, "", "en")]
    rng.shuffle(rows)
    spark.createDataFrame([(*r, f"chunk{k}", "x") for k, r in enumerate(rows)], "doc_id bigint, text string, lang string, chunk string, start string").write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame(list(enumerate(items)), "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    want = plain_pipeline(rows, items)
    out = corpus_pipeline.run(spark, str(tmp_path)).collect()
    got = {}
    for p in sorted(out, key=lambda p: (p.doc_id, p.start)):
        n, crcs = got.setdefault(p.doc_id, [0, []])
        assert p.start == n and zlib.crc32(np.asarray(want[p.doc_id][n : n + p.length], "<u4").tobytes()) == p.ids_crc32
        got[p.doc_id][0] += p.length
    assert {d: n for d, (n, _) in got.items()} == {d: len(ids) for d, ids in want.items()}
    assert len(want) >= 30 and {401, 402} <= set(want) and not {101, 201, 301, 501, 502, 503} & set(want)
    lengths = {}
    for p in out:
        lengths[p.sequence_id] = lengths.get(p.sequence_id, 0) + p.length
    assert all(n == 4096 or n & (n - 1) == 0 for n in lengths.values())


def test_pipeline_edges(spark, tmp_path):
    """Null ids, repeated rows, extra columns with the stages' own names, and an empty table."""
    schema = "doc_id bigint, text string, lang string, node string, band int, class_id int, __text string"
    text = " ".join(f"the house of the king and queen number{k}" for k in range(9))
    rows = [(None, text + " nothing", "en"), (None, "the other text of the people in the town", "en"), (1, text, "en"), (1, text, "en"), (2, "the second text about the river and the bridge", "en")]
    data = [(*r, "n", 1, 2, "t") for r in rows]
    spark.createDataFrame([(1, "an item that is in no document of this table")], "item_id bigint, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    docs = spark.createDataFrame(data, schema)
    for k, (name, stage) in enumerate(corpus_pipeline.STAGES[:-1]):
        new = stage(spark, docs, str(tmp_path))
        assert new.columns == docs.columns, name
        new.write.parquet(f"{tmp_path}/{k}")
        docs = spark.read.parquet(f"{tmp_path}/{k}")
    assert sorted((r.doc_id or 0) for r in docs.collect()) == [0, 0, 1, 2]
    assert sorted({(r.doc_id or 0) for r in corpus_pipeline.STAGES[-1][1](spark, docs, str(tmp_path)).collect()}) == [0, 1, 2]
    empty = spark.createDataFrame([], schema)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, empty, str(tmp_path)).count() == 0


def test_language_stage_rejects_what_no_language_claims(spark, texts):
    schema = "doc_id bigint, text string, lang string"
    known = spark.read.parquet("/root/testdata/sf0.01/documents.parquet").select("doc_id", "text", "lang")
    foreign = ["Быстрая коричневая лиса прыгает через ленивую собаку", "敏捷的棕色狐狸跳过了懒狗", "Szybki brązowy lis przeskakuje nad leniwym psem"]
    junk = ["xkq zzpw qqrt vbnm lkjh wwxz ptkq", "qzjx wvkp xxgh jjqz kvwx pqzz hhjk zxqv bbkq"]
    short = [r.text for r in known.where("length(text) between 12 and 60 and text rlike '^[A-Za-z .,]+$'").orderBy("doc_id").limit(20).collect()]
    rows = [(1_000_000 + k, t, None) for k, t in enumerate(foreign + junk + short)]
    kept = corpus_pipeline.keep_known_language(spark, known.unionByName(texts(rows, schema)), "")
    new = {r.doc_id - 1_000_000 for r in kept.where("doc_id >= 1000000").collect()}
    assert len(short) >= 3 and new == set(range(5, 5 + len(short)))
    assert kept.where("doc_id < 1000000").count() == known.where(r"text rlike '\\p{L}'").count()
