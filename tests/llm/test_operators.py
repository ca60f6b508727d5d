"""Each operator against a plain version, and on nulls, empty and long texts, ties, repeats, empty tables, other columns."""

import hashlib
import json
import random
import re
import zlib
from collections import Counter

import numpy as np
from reachlab import _tokenizer_assets
import pytest
from pyspark.sql import functions as F

from reachlab.llm import chat, decontaminate, exchange, language, media, near_dup, packing, pii, substring_dedup, token_count, url_filter

EDGE = [(1, None), (2, ""), (3, "one two three"), (4, "one two three"), (4, "one two three"), (5, "été " * 3000), (6, "…, !"), (None, "no id here")]


def extended(df):
    """With more columns, whose names the operators use themselves."""
    return df.withColumn("chunk", F.lit("x")).withColumn("hashes", F.lit(1)).withColumn("start", F.lit(2)).withColumn("n_bytes", F.lit("y"))


# --- 1 media
def test_media_round_trip(spark, texts):
    rows = EDGE + [(7, "a" * 576), (8, "b" * 577)]
    found = media.media_columns(extended(texts(rows)), keep_media=True).collect()
    assert len(found) == len(rows)
    for r, (d, t) in zip(sorted(found, key=lambda r: (r.doc_id is None, r.doc_id, r.n_bytes)), sorted(rows, key=lambda x: (x[0] is None, x[0], len((x[1] or "").encode()))), strict=True):
        raw = (t or "").encode()
        payload = raw + b"\xff" * (max(576, -(-len(raw) // 576) * 576) - len(raw))
        assert media.from_wav(bytes(r.media)) == payload
        assert (r.doc_id, r.n_bytes, r.payload_bytes, r.tail_crc32) == (d, len(raw), len(payload), zlib.crc32(payload[-32:]))
        assert r.payload_sha256 == hashlib.sha256(payload).hexdigest() and r.media_sha256 == hashlib.sha256(bytes(r.media)).hexdigest()
        assert r.fingerprint == sorted(r.fingerprint)
    assert media.media_columns(texts([])).count() == 0


def test_fingerprint_follows_tones():
    """Two bursts, bin 50 and then bin 120, three steps apart: their pair is there, at the first one's time."""
    n, t = media.FRAME * 8, np.arange(media.FRAME * 8)
    burst = lambda f, at: np.sin(2 * np.pi * f * t / media.FRAME) * np.exp(-(((t - at) / 200.0) ** 2))
    first, second = media.HOP * 8 + media.FRAME // 2, media.HOP * 11 + media.FRAME // 2
    codes = media.fingerprint((128 + 60 * burst(50, first) + 60 * burst(120, second)).astype(np.uint8)[:n])
    assert (8 << 32 | 50 << 20 | 120 << 8 | 3) in codes.tolist()
    assert (np.diff(codes >> 32) >= 0).all()


def fingerprint_by_hand(raw):
    """Frame by frame, bin by bin."""
    frames = [np.frombuffer(raw[k : k + media.FRAME], np.uint8).astype(np.float32) for k in range(0, len(raw) - media.FRAME + 1, media.HOP)]
    power = []
    for x in frames:
        y = np.fft.rfft(((x - x.mean()) * np.hanning(media.FRAME).astype(np.float32))[None, :], axis=1)[0]
        power.append((y.real**2 + y.imag**2).tolist())
    found = []
    for k, p in enumerate(power):
        for low, high in media.BANDS:
            best = max(range(low, high), key=lambda f: p[f])
            rest = lambda q: max(q[low:high])
            if p[best] > 1e-3 and p[best] >= p[best - 1] and p[best] >= p[min(best + 1, len(p) - 1)]:
                if all(p[best] > rest(q) for q in power[max(0, k - media.AROUND) : k]) and all(p[best] >= rest(q) for q in power[k + 1 : k + 1 + media.AROUND]):
                    found.append((k, best))
    return sorted(a << 32 | f << 20 | g << 8 | b - a for a, f in found for b, g in found if 1 <= b - a <= media.REACH)


def test_fingerprint_against_brute_force():
    rng = random.Random(9)
    some = 0
    for n in (1, 600, 5000, 40_000):
        raw = media.pad("".join(rng.choice("the quick brown fox é ") for _ in range(n)).encode())
        found = media.fingerprint(np.frombuffer(raw, np.uint8)).tolist()
        assert found == fingerprint_by_hand(raw)
        some += len(found)
    assert some > 100


def test_fingerprint_links_moved_excerpts(spark):
    """The same text at another offset keeps a good part of its pairs, another text hardly any."""
    docs = [r.text for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("length(text) > 6000").orderBy("doc_id").limit(12).collect()]
    pairs = lambda raw: set((media.fingerprint(np.frombuffer(media.pad(raw), np.uint8)) & 0xFFFFFFFF).tolist())
    whole = [pairs(d.encode()) for d in docs]
    moved = [pairs(b"x" * (37 + 41 * k) + d.encode()) for k, d in enumerate(docs)]
    same = np.mean([len(a & b) / len(a) for a, b in zip(whole, moved, strict=True)])
    other = np.mean([len(a & b) / len(a) for a, b in zip(whole, moved[1:] + moved[:1], strict=True)])
    assert same > 0.3 and other < 0.1 and same > 5 * other, (same, other)


# --- 2 pseudonyms
KEY = pii.Key("test key")


def one(spark, text):
    return pii.pseudonymize(spark.createDataFrame([(1, text)], "doc_id bigint, text string"), KEY).first().text


def luhn(s):
    d = [int(c) for c in s if c.isdigit()][::-1]
    return sum(x if k % 2 == 0 else (2 * x - 9 * (x > 4)) for k, x in enumerate(d)) % 10 == 0


def test_pseudonyms_keep_format_and_links(spark):
    text = "a.b1@mail.example.com 4111111111111111 4111-1111-1111-1111 4111111111111112 +1 (974) 555-3436 83.229.25.121 999.1.1.1 2024-02-29 2023-02-29 123-45-6789 666-12-1234 GB82WEST12345698765432 version 4.0."
    out = one(spark, text)
    a, b = text.split(" "), out.split(" ")
    assert len(a) == len(b)
    assert re.fullmatch(r"[a-z]\.[a-z][0-9]@mail\.example\.com", b[0]) and b[0] != a[0]
    assert luhn(b[1]) and b[1] != a[1] and b[2].replace("-", "") == b[1] and b[3] == a[3]
    assert b[4] == "+1" and re.fullmatch(r"\([0-9]{3}\)", b[5]) and b[5:7] != a[5:7]
    assert all(0 <= int(x) < 256 for x in b[7].split(".")) and b[8] == a[8]
    assert re.fullmatch(r"[0-9]{4}-[0-9]{2}-[0-9]{2}", b[9]) and b[10] == a[10]
    assert b[11] != a[11] and b[12] == a[12]
    digits = "".join(str(int(c, 36)) for c in b[13][4:] + b[13][:4])
    assert int(digits) % 97 == 1 and b[13] != a[13] and b[14:] == a[14:]
    assert one(spark, "again: 4111111111111111 and 2024-02-29") == f"again: {b[1]} and {b[9]}"
    assert pii.pseudonymize(spark.createDataFrame([(1, text)], "doc_id bigint, text string"), pii.Key("other")).first().text != out


def test_date_and_pair_permutations_are_bijections(spark):
    grid = spark.range(60 * 7).select(pii.feistel_pair(F.lit("k"), "x", F.floor(F.col("id") / 7), F.col("id") % 7, 60, 7).alias("p"))
    assert grid.select("p.a", "p.b").distinct().count() == 420
    codes = spark.range(1000).select(pii.feistel_chars(F.lit("k"), "x", F.lpad(F.col("id").cast("string"), 3, "0")).alias("c"))
    assert codes.distinct().count() == 1000
    hexes = spark.range(256).select(pii.feistel_chars(F.lit("k"), "x", F.lower(F.lpad(F.hex("id"), 2, "0")), hexadecimal=True).alias("c"))
    assert hexes.distinct().count() == 256


class Plain:
    """The same permutation on Python values, for digits, letters and pairs of numbers."""

    def __init__(self, key):
        self.key = key

    def number(self, kind, step, value, below):
        digest = hashlib.sha256(f"{self.key}|{kind}|{step}|{value}".encode()).hexdigest()
        return int(digest[:14], 16) % below

    def pair(self, kind, a, b, size_a, size_b):
        for k in range(pii.ROUNDS):
            if k % 2 == 0:
                a = (a + self.number(kind, k, b, size_a)) % size_a
            else:
                b = (b + self.number(kind, k, a, size_b)) % size_b
        return a, b

    def chars(self, kind, value, hexadecimal=False):
        def cell(c):
            if hexadecimal:
                return int(c, 16), 16
            return (int(c), 10) if c.isdigit() else (ord(c) - 97, 26)

        cells = [cell(c) for c in value.lower() if c.isascii() and c.isalnum()]
        one, two = cells[: len(cells) // 2], cells[len(cells) // 2 :]
        for k in range(pii.ROUNDS):
            own, other = (one, two) if k % 2 == 0 else (two, one)
            seen = ",".join(str(v) for v, _ in other)
            own[:] = [((v + self.number(kind, f"{k}:{n}", seen, r)) % r, r) for n, (v, r) in enumerate(own)]
        new = iter("0123456789abcdef"[v] if r == 16 else str(v) if r == 10 else chr(97 + v) for v, r in one + two)
        upper = hexadecimal and value != value.lower() and value == value.upper()
        return "".join((c2.upper() if c != c.lower() or upper else c2) if c.isascii() and c.isalnum() and (c2 := next(new)) else c for c in value)


def test_pseudonyms_against_plain_python(spark):
    p = Plain("test key")
    for name in ("jane.doe7", "A_b-99", "x"):
        assert one(spark, f"to {name}@mail.example.com now") == f"to {p.chars('email', name)}@mail.example.com now"
    for secret in ("abcdefghijklmnopqrst", "Abc-DEF_ghi-JKL-mno1", "abcdefghijklmnop"):
        for head in ("password: ", 'api_key="', "TOKEN=", "secret = "):
            assert one(spark, f"x {head}{secret} y") == f"x {head}{p.chars('secret', secret)} y"
    for digest in ("0123456789abcdef" * 2, "0123456789ABCDEF" * 4):
        assert one(spark, f"id {digest}.") == f"id {p.chars('secret', digest, True)}."
    ip = p.pair("ip", 10 * 256 + 1, 2 * 256 + 3, 65536, 65536)
    assert one(spark, "at 10.1.2.3!") == f"at {ip[0] // 256}.{ip[0] % 256}.{ip[1] // 256}.{ip[1] % 256}!"
    area, rest = p.pair("ssn", 700 - 2, 11 * 9999 + 1233, 898, 99 * 9999)
    assert one(spark, "ssn 700-12-1234") == f"ssn {area + 1 + (area >= 665):03d}-{rest // 9999 + 1:02d}-{rest % 9999 + 1:04d}"
    body = p.chars("card", "411111111111111")
    check = next(c for c in "0123456789" if luhn(body + c))
    assert one(spark, "4111111111111111") == body + check
    assert one(spark, "call +1 555 123 4567") == f"call +1{p.chars('phone', ' 555 123 4567')}"
    for kept in ("no secret here at all", "password: short", "passwords abcdefghijklmnopqrst", "abcdefghijklmnopqrst"):
        assert one(spark, kept) == kept


def test_key_is_in_no_plan(spark, tmp_path):
    df = spark.createDataFrame([(1, "4111111111111111")], "doc_id bigint, text string")
    secret = "a very hidden key"
    found = pii.pseudonymize(df, pii.Key(secret))
    found.collect()
    q = found._jdf.queryExecution()
    assert secret not in q.toString() and secret not in q.executedPlan().toString() and secret not in q.simpleString() and secret not in repr(pii.Key(secret))
    (tmp_path / "key").write_text(secret + "\n")
    assert pii.pseudonymize(df, pii.Key(path=str(tmp_path / "key"))).first().text == found.first().text
    with pytest.raises(ValueError):
        pii.pseudonymize(df, pii.Key())


def test_pii_edges(spark, texts):
    out = pii.pseudonymize(extended(texts(EDGE)), KEY, count_col="n")
    assert sorted((r.doc_id is None, r.doc_id or 0, r.text or "") for r in out.collect()) == sorted((d is None, d or 0, t or "") for d, t in EDGE)
    assert {r.n for r in out.collect()} == {0} and out.where("text IS NULL").count() == 1
    assert not re.search("Python|Arrow|Pandas", out._jdf.queryExecution().toString())
    assert pii.pseudonymize(texts([]), KEY).count() == 0


# --- 3 language
def test_language_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    model = language.train(docs, usable=~language.held_out())
    found = language.identify(docs, model, keep=("doc_id", "lang", "text")).where(language.held_out()).where(F.length("text") > 40).collect()
    assert sum(r.lang == r.lang_pred for r in found) >= 0.99 * len(found)
    assert all(0 <= r.score <= 1 for r in found)


def test_language_edges(spark, texts):
    train = [(k, t, v) for k in range(12) for t, v in (("the house of the king and the queen", "en"), ("la maison des amis est belle", "fr"), ("das Haus ist nicht sehr schön", "de"))]
    model = language.train(texts(train, "doc_id bigint, text string, lang string"))
    found = language.identify(extended(texts([*EDGE, (9, "12 34"), (10, "the queen")])), model).collect()
    by = {r.doc_id: r for r in found}
    assert by[1].lang_pred == by[2].lang_pred == by[6].lang_pred == by[9].lang_pred == "und" and by[10].lang_pred == "en" and by[1].score == 0
    assert language.train(texts([], "doc_id bigint, text string, lang string")) is None
    assert language.identify(texts(EDGE), None).where("lang_pred <> 'und'").count() == 0
    assert language.keep_identified(texts(EDGE), model, 0.0).count() == 5


def test_language_sample_depends_on_training_rows_alone(texts):
    schema = "doc_id bigint, text string, lang string"
    train = [(k, f"the house of word{k}", "en") for k in range(8)] + [(100 + k, f"la maison de mot{k}", "fr") for k in range(8)]
    junk = [(1000 + k, "12 34", "en") for k in range(400)] + [(2000 + k, "held out text", "fr") for k in range(400)]
    models = [language.train(texts(rows, schema), usable=F.col("doc_id") < 2000, per_language=5) for rows in (train, train + junk)]
    assert models[0].languages == models[1].languages == [["en"], ["fr"]]
    assert (models[0].weights == models[1].weights).all()


# --- 4 packing
def test_packing_is_whole_and_gapless(spark, texts):
    rng = random.Random(5)
    words = ["the", "of", "Über", "naïve", "don't", "x1y2", "...", "日本", "a_b", "'s", "²", "İx", "é" * 40]
    rows = [*EDGE, *[(100 + k, " ".join(rng.choice(words) for _ in range(rng.choice([1, 50, 3000])))) for k in range(40)]]
    rows = [(d if d is not None else 99, t) for d, t in rows if d != 4] + [(4, "one two three")]
    pieces = packing.pack_sequences(extended(texts(rows)), window=512, keep_ids=True).collect()
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    for d, text in rows:
        ids = [*t.encode(text or "", add_special_tokens=False).ids, 2]
        own = sorted((p for p in pieces if p.doc_id == d), key=lambda p: p.start)
        assert [i for p in own for i in p.ids] == ids
        assert all(p.doc_tokens == len(ids) and p.ids_crc32 == zlib.crc32(np.asarray(p.ids, "<u4").tobytes()) for p in own)
    for s in {p.sequence_id for p in pieces}:
        own = sorted((p for p in pieces if p.sequence_id == s), key=lambda p: p.offset)
        size = 0
        for p in own:
            assert p.offset == size
            size += p.length
        assert size == 512 or size & (size - 1) == 0
    assert packing.pack_sequences(texts([])).count() == 0


def test_packing_takes_special_strings_and_repeats(spark, texts):
    """Ids are those of the plain call of the tokenizer; repeated rows are documents of their own."""
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json"))
    rows = [(1, "a <|startoftext|> b"), (2, "<|ENDOFTEXT|> c<|endoftext|>"), (3, "one two"), (3, "one two"), (None, "<|endoftext|>")]
    pieces = packing.pack_sequences(texts(rows).coalesce(1), keep_ids=True).collect()
    got = sorted(((p.doc_id or 0, p.start, tuple(p.ids)) for p in pieces))
    whole = {}
    for d, _, ids in got:
        whole.setdefault(d, []).extend(ids)
    for d, text in rows[:2] + rows[4:]:
        assert whole[d or 0] == [*t.encode(text, add_special_tokens=False).ids, 2]
    assert whole[3] == 2 * [*t.encode("one two", add_special_tokens=False).ids, 2]


def test_word_encoder_cuts_as_the_library(monkeypatch):
    """Every character that the encoder cuts itself, contractions and signs in any order, and texts cut into parts."""
    monkeypatch.setattr(packing, "AT_ONCE", 300)
    e = packing.WordEncoder(_tokenizer_assets.path("word_bpe_49k.json"), 1000)
    rng = random.Random(11)
    plain = [chr(c) for c in range(0x20AD) if e._plain.fullmatch(chr(c))]
    parts = ["'s", "'ll", "'re", "'t", "'d", "'m", "'ve", "'", " ", "\n", "a", "ll", "s", "÷", "×", "é", "1", "23", "...", "‧", "€", "ſ", "\u212a", "ª", "<|endoftext|>"]
    rows = ["".join(rng.choice(parts if rng.random() < 0.6 else plain) for _ in range(rng.randint(0, 40))) for _ in range(1500)]
    rows += [x for c in plain for x in (c, f"a{c}b", f"1{c}'s{c}'{c}")] + ["", " ", "x" * 1000, "one, two's 3 " * 200, "".join(plain) * 5]
    want = [np.asarray(e.tokenizer.encode(t, add_special_tokens=False).ids, "<u4").tobytes() for t in rows]
    assert e.encode_all(rows) == want and [e(t) for t in rows[-200:]] == want[-200:]
    assert e.encode_all([]) == []


def test_words_in_use_go_to_the_library_once():
    """With a comma or a stop behind them, and however many others come between."""
    sent = Counter()

    class Counted:
        def __init__(self, tokenizer):
            self.own = tokenizer

        def encode(self, text, **more):
            sent.update(text.split())
            return self.own.encode(text, **more)

        def encode_batch_fast(self, texts, **more):
            sent.update(w for t in texts for w in t.split())
            return self.own.encode_batch_fast(texts, **more)

    e = packing.WordEncoder(_tokenizer_assets.path("word_bpe_49k.json"), 1000)
    for name in {"tokenizer", "merger"} & set(vars(e)):
        setattr(e, name, Counted(getattr(e, name)))
    letters, rng = "abcdefghij", random.Random(2)
    often = ["".join(rng.choice(letters) for _ in range(11)) for _ in range(40)]
    for k in range(30):
        seldom = ["".join(rng.choice(letters) for _ in range(12)) for _ in range(200)]
        e.encode_all([" ".join(seldom), f"{[' ', ', ', '. ', '; '][k % 4]}".join(often)])
        assert len(e.known) < 2000
    assert [sent[w] for w in often] == [1] * len(often)


def sum_of_squares_by_hand(s, size):
    """The least sum over all places a piece may go to, each tried on a copy of the array."""
    total = lambda c: int((c * c).sum())
    out = []
    for level in [-1, *np.flatnonzero(s.count)]:
        c, extra = np.asarray(s.count), 0
        fill = min(w[0] for w in s.at_level[level]) if level >= 0 else 0
        if level >= 0:
            c[level] -= 1
        end = fill + size
        if end > s.window:
            end, extra = end - s.window, s.split
        if end < s.window - s.slack:
            c[end // s.grain] += 1
        out.append(total(c) + extra - total(np.asarray(s.count)))
    return min(out)


def test_sum_of_squares_level():
    rng = random.Random(3)
    s = packing.SumOfSquares(window=1024)
    most = 0
    for k in range(3000):
        size = rng.choice([rng.randint(1, 1023), 600, 513])
        topped = sum(s.window - f for f, *_ in s.nearly if s.window - f <= size)
        if not topped:
            assert s.choose(size)[1] == sum_of_squares_by_hand(s, size)
        s.place(((k,), 0, bytes(4 * size), size))
        assert [len(x) for x in s.at_level] == s.count and s.levels == np.flatnonzero(s.count).tolist()
        most = max(most, s.n_open)
    assert most < 64
    same = packing.SumOfSquares(window=1024)
    for k in range(20_000):
        same.place(((k,), 0, bytes(4 * 600), 600))
    assert same.n_open < 64


def test_windows_close_by_the_rule(spark):
    """At 32 partitions nine in ten of the remainders' ids lie in windows that the rule closed, and nothing is padded."""
    docs = spark.read.parquet("/root/testdata/sf0.1/documents.parquet").select("doc_id", "text")
    rng, by_rule, drained = np.random.default_rng(1), 0, 0
    sizes = rng.permutation(np.asarray([r.n for r in docs.select((F.length(F.coalesce("text", F.lit(""))) / 4 + 1).cast("int").alias("n")).collect()]) % packing.WINDOW)
    for part in np.array_split(sizes[sizes > 0], 32):
        s = packing.SumOfSquares()
        by_rule += packing.WINDOW * sum(len(s.place(((k,), 0, bytes(4 * int(n)), int(n)))) for k, n in enumerate(part))
        rest = s.finish()
        drained += sum(len(p[2]) // 4 for w in rest for p in w)
        assert all(sum(len(p[2]) // 4 for p in w) in (packing.WINDOW, *(1 << b for b in range(12))) for w in rest)
    assert by_rule + drained == sizes.sum() and by_rule >= 0.9 * (by_rule + drained)


# --- 5 decontamination
def edit_distance_inside(pattern, text):
    row = [0] * (len(text) + 1)
    for k, c in enumerate(pattern, 1):
        new = [k]
        for j, x in enumerate(text, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (c != x)))
        row = new
    return min(row)


def test_myers_against_dynamic_programming():
    rng = random.Random(1)
    for _ in range(300):
        p = "".join(rng.choice("abc") for _ in range(rng.randint(1, 90)))
        t = "".join(rng.choice("abc") for _ in range(rng.randint(0, 120)))
        best = edit_distance_inside(p, t)
        found = decontaminate.best_end(p, t, len(p))
        assert (found[0] if found else len(p)) == best
        assert (decontaminate.best_end(p, t, best - 1) is None) or best == 0


def test_contaminated_against_brute_force(spark, texts):
    rng = random.Random(2)
    item = lambda: " ".join("".join(rng.choice("abcdefgh") for _ in range(rng.randint(2, 8))) for _ in range(rng.randint(8, 25)))
    items = [(k, item()) for k in range(8)] + [(8, None), (9, ""), (10, "!!"), (11, "short")]
    docs = []
    for k in range(60):
        p = list(rng.choice(items[:8])[1])
        for _ in range(rng.randint(0, len(p) // 6)):
            at = rng.randrange(len(p))
            p[at : at + rng.randint(0, 1)] = rng.choice("abcdefgh ")
        docs.append((k, f"{item()}. {''.join(p).upper()}\n{item()}"))
    docs += [(100, None), (101, ""), (102, items[0][1])]
    found = {(r.doc_id, r.item_id): r.edits for r in decontaminate.contaminated(extended(texts(docs)), texts(items, "item_id bigint, text string")).collect()}
    want = {}
    for d, t in docs:
        for i, p in items:
            n = decontaminate.normal(p)
            text = decontaminate.normal(t)
            if n and len(n) < 10 and f" {n} " not in f" {text} ":
                continue
            if n and t and (e := edit_distance_inside(n, text)) <= int(0.1 * len(n)):
                want[d, i] = e
    assert found == want and len(want) > 20
    kept = decontaminate.drop_contaminated(texts(docs), texts(items, "item_id bigint, text string"))
    assert {r.doc_id for r in kept.collect()} == {d for d, _ in docs} - {d for d, _ in want}
    assert decontaminate.contaminated(texts([]), texts(items, "item_id bigint, text string")).count() == 0
    assert decontaminate.contaminated(texts(docs), texts([], "item_id bigint, text string")).count() == 0


def test_short_items_are_whole_words_and_rows_repeat(spark, texts):
    items = texts([(1, "art"), (2, "a"), (3, "Art"), (4, None)], "item_id bigint, text string")
    rows = [(1, "it started"), (2, "the art, of"), (2, "the art, of"), (None, "A start"), (3, "x " * 100_000 + "art"), (4, "art"), (5, "partart arts")]
    df = texts(rows).withColumn("item_id", F.lit(99)).withColumn("edits", F.lit("x")).withColumn("ends", F.lit(0.5))
    found = sorted((r.doc_id or 0, r.item_id, r.edits) for r in decontaminate.contaminated(df, items).collect())
    assert found == [(0, 2, 0), (2, 1, 0), (2, 1, 0), (2, 3, 0), (2, 3, 0), (3, 1, 0), (3, 3, 0), (4, 1, 0), (4, 3, 0)]
    kept = decontaminate.drop_contaminated(df, items)
    assert kept.columns == df.columns and sorted(r.doc_id for r in kept.collect()) == [1, 5]
    assert decontaminate.drop_contaminated(df, items.limit(0)).count() == len(rows)


# --- 6 token counts
def test_token_tree_follows_edits():
    count = token_count.counter()
    rng = random.Random(4)
    parts = ["the ", "'s", "'r", "e", "  ", "\n", "x", "12", "é", "_", " don't", "日本 ", "\t \t"]
    for _ in range(60):
        text = "".join(rng.choice(parts) for _ in range(rng.choice([0, 3, 200, 900])))
        tree = token_count.TokenTree(text, count)
        for _ in range(8):
            at, cut = rng.randint(0, len(text) + 2), rng.choice([0, 0, 1, 3, 200])
            put = "".join(rng.choice(parts) for _ in range(rng.choice([0, 1, 2, 400])))
            at = min(at, len(text))
            text = text[:at] + put + text[at + cut :]
            tree.edit(at, cut, put)
            assert tree.text() == text and tree.chars == len(text)
            assert tree.tokens == len(count.encoding.encode_ordinary(text))
    long = "word and word " * 20_000
    tree = token_count.TokenTree(long, count)
    tree.edit(100_000, 3, "x")
    assert tree.reencoded < 2000


def test_token_count_edges(spark, texts):
    found = token_count.count_edited(token_count.sample_edits(extended(texts(EDGE)))).collect()
    assert len(found) == len(EDGE) and all(r.n_edits == 3 for r in found)
    assert token_count.count_edited(token_count.sample_edits(texts([]))).count() == 0
    none = texts([(1, "a b"), (2, None)]).withColumn("edits", F.lit(None).cast(token_count.EDITS))
    assert {(r.doc_id, r.tokens_after) for r in token_count.count_edited(none).collect()} == {(1, 2), (2, 0)}


def counts_by_hand(text, edits):
    """Whole texts tokenized before and after, edits applied to a plain string."""
    whole = lambda t: len(token_count.counter().encoding.encode_ordinary(t))
    text, new = text or "", text or ""
    for at, cut, put in edits:
        at = min(max(at or 0, 0), len(new))
        cut = min(max(cut or 0, 0), len(new) - at)
        new = new[:at] + (put or "") + new[at + cut :]
    return whole(text), whole(new), len(new), new


def test_stored_trees_follow_an_edits_table(spark, texts, tmp_path):
    rng = random.Random(12)
    words = ["the", "don't", "Über", "x1y2", "...", "日本", "\n\n", "12345"]
    rows = [(k, " ".join(rng.choice(words) for _ in range(rng.choice([0, 1, 90, 4000])))) for k in range(12)] + [(50, None), (51, "")]
    token_count.with_trees(extended(texts(rows))).write.parquet(f"{tmp_path}/0")
    now, schema = dict(rows), "doc_id bigint, seq bigint, at bigint, cut bigint, put string"
    for step in range(2):
        edits = {d: [(rng.randint(-3, 9000), rng.choice([0, 5, None, 300]), rng.choice(["", " new ", None, "'s 99"])) for _ in range(rng.randint(1, 4))] for d in [*range(0, 12, 2), 50, 51]}
        table = spark.createDataFrame([(d, n, *e) for d, es in edits.items() for n, e in enumerate(es)] + [(999, 0, 1, 1, "x")], schema).orderBy(F.rand(3))
        stored = spark.read.parquet(f"{tmp_path}/{step}")
        new = token_count.apply_edits(stored, table, keep_text=True)
        found = {r.doc_id: r for r in new.collect()}
        assert set(found) == set(edits)
        for d, es in edits.items():
            before, after, chars, text = counts_by_hand(now[d], es)
            r = found[d]
            assert (r.tokens_before, r.tokens_after, r.chars_after, r.text, r.n_edits) == (before, after, chars, text, len(es))
            assert sum(r.tree.tokens) == after and sum(r.tree.chars) == chars
            assert r.chars_reencoded < 6000 * len(es)
            now[d] = text
        rest = stored.where(~F.col("doc_id").isin(list(edits))).select("doc_id", "text", "tree")
        rest.unionByName(new.select("doc_id", "text", "tree")).write.parquet(f"{tmp_path}/{step + 1}")
    with pytest.raises(Exception, match="another text"):
        token_count.apply_edits(stored.withColumn("text", F.lit("something else")), table).collect()


def test_count_edited_against_brute_force(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select("doc_id", "text")
    edited = token_count.sample_edits(docs)
    want = {r.doc_id: counts_by_hand(r.text, [(e["at"], e["cut"], e["put"]) for e in r.edits]) for r in edited.collect()}
    found = {r.doc_id: (r.tokens_before, r.tokens_after, r.chars_after, r.text) for r in token_count.count_edited(edited, keep_text=True).collect()}
    assert found == want and len(want) >= 200


# --- 7 substrings
def removed_by_hand(rows):
    words = {d: re.findall(r"[^\x20\x09-\x0D]+", t or "") for d, t in rows}
    first = {}
    for d in sorted(words):
        for k in range(len(words[d]) - 12):
            first.setdefault(tuple(words[d][k : k + 13]), d)
    out = {}
    for d, w in words.items():
        gone = set()
        for k in range(len(w) - 12):
            if first[tuple(w[k : k + 13])] < d:
                gone.update(range(k, k + 13))
        kept = " ".join(x for k, x in enumerate(w) if k not in gone)
        out[d] = (len(w), len(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out


@pytest.mark.parametrize("small", [False, True])
def test_substrings_against_brute_force(spark, texts, monkeypatch, small):
    if small:
        monkeypatch.setattr(exchange, "CHUNK_BYTES", 3000)
        monkeypatch.setattr(exchange, "BUCKET_HASHES", 200)
    rng = random.Random(6)
    word = lambda: rng.choice(["a", "bé", "c.", "dd", "E", "f\u00a0f", "long" * 20])
    shared = [[word() for _ in range(rng.choice([12, 13, 14, 40]))] for _ in range(6)]
    rows = []
    for d in range(60):
        w = [word() + str(rng.randint(0, 99)) for _ in range(rng.randint(0, 60))]
        for _ in range(rng.randint(0, 3)):
            at = rng.randint(0, len(w))
            w[at:at] = rng.choice(shared)
        rows.append((d, rng.choice([" ", "\n", " \t"]).join(w)))
    rows += [(100, None), (101, ""), (102, rows[3][1]), (103, rows[3][1])]
    found = {r.doc_id: (r.n_words, r.n_removed, r.kept_sha256) for r in substring_dedup.dedup_substrings(extended(texts(rows))).collect()}
    assert found == removed_by_hand(rows)


def test_substring_edges(spark, texts):
    long = " ".join(map(str, range(20)))
    rows = [(None, long), (None, long), (1, long), (1, long), (2, long)]
    found = sorted((r.doc_id or 0, r.n_removed) for r in substring_dedup.dedup_substrings(texts(rows)).collect())
    assert found == [(0, 0), (0, 0), (1, 0), (1, 0), (2, 20)]
    assert substring_dedup.dedup_substrings(texts([])).count() == 0


def test_windows_with_equal_hashes_are_told_apart():
    """The same first half of a digest does not make two windows one: the second half and the ids decide."""
    group, row = np.array([0, 1, 0, 0, 1]), np.array([0, 0, 1, 2, 2])
    notes = [substring_dedup._pack_windows(np.array(x, substring_dedup._WINDOW)) for x in ([(5, 77), (9, 4)], [(3, 88)], [(8, 77), (2, 4)])]
    assert substring_dedup._earlier(group, row, notes).tolist() == [False, True, False, True, False]


def test_digests_cover_the_words_alone():
    import pyarrow as pa

    table = pa.table({"text": pa.array(["a  b\tc d", "a b c\n\nd", "ab c d e"], pa.large_string())})
    c = substring_dedup._Chunk(table, 2)
    one, two = c.digests(c.first[:-1], 3)
    want = [hashlib.blake2b(w, digest_size=12).digest() for w in (b"a b c", b"a b c", b"ab c d")]
    assert [int(a).to_bytes(8, "little") + int(b).to_bytes(4, "little") for a, b in zip(one, two, strict=True)] == want


# --- 8 near duplicates
def test_near_duplicates_against_brute_force(spark, texts, monkeypatch):
    monkeypatch.setattr(exchange, "CHUNK_BYTES", 20_000)
    monkeypatch.setattr(exchange, "BUCKET_HASHES", 2000)
    rng = random.Random(8)
    base = [[f"w{rng.randint(0, 3000)}" for _ in range(150)] for _ in range(12)]
    rows = []
    for k, w in enumerate(base * 5):
        w = list(w)
        for _ in range(rng.choice([0, 1, 2, 3, 6, 12, 20])):
            w[rng.randrange(len(w))] = f"n{rng.randint(0, 9999)}"
        rows.append((k, " ".join(w)))
    rows += [(200, None), (201, None), (202, ""), (203, ""), (204, "two words"), (205, "two words"), (206, "Two words!"), (207, "!!"), (208, "??")]
    found = {r.doc_id: r.class_id for r in near_dup.near_duplicates(extended(texts(rows))).collect()}
    shingles = {d: {tuple(t.split()[k : k + 5]) for k in range(len(t.split()) - 4)} for d, t in rows[:60]}
    for a in range(60):
        for b in range(a):
            j = len(shingles[a] & shingles[b]) / len(shingles[a] | shingles[b])
            if j >= 0.83:
                assert found[a] == found[b], (a, b, j)
            if a % 12 != b % 12:
                assert found[a] != found[b]
    assert found[200] == 200 and found[201] == 201 and found[203] == found[202] and found[206] == found[205] == found[204] and found[207] != found[208]
    assert near_dup.near_duplicates(texts([])).count() == 0
    kept = {r.doc_id for r in near_dup.one_of_each(texts([*rows, (None, "x"), (300, "solo"), (300, "solo")])).collect()}
    assert kept == {d for d, c in found.items() if d == c} | {None, 300}


@pytest.mark.parametrize("n", [300, 20_000])
def test_sampling_matches_weighted_jaccard(n):
    """Also for long texts, whose shingles share cells of the tables of variates."""
    rng = np.random.default_rng(3)
    cut = n // 5
    hashes = np.sort(rng.integers(0, 1 << 63, n, dtype=np.uint64))
    weights = rng.uniform(0.5, 2, n - cut).astype(np.float32) if n < 1000 else np.ones(n - cut, np.float32)
    a = (hashes[: n - cut], weights)
    b = (hashes[cut:], np.concatenate([weights[cut:] * np.float32(0.9 if n < 1000 else 1), rng.uniform(0.5, 2, cut).astype(np.float32) if n < 1000 else np.ones(cut, np.float32)]))
    s = near_dup.Sampler(600).draw(near_dup.Sets(np.concatenate([a[0], b[0]]), np.concatenate([a[1], b[1]]), np.array([0, n - cut, 2 * (n - cut)])))
    assert abs((s[0] == s[1]).mean() - near_dup.weighted_jaccard(a, b)) < 0.06
    assert len(set(s[0].tolist())) > 0.9 * min(600, n) * (0.6 if n < 1000 else 1)


def sets_by_hand(docs):
    """Weighted shingles of each text, from the definition, in plain Python."""
    words = {d: re.findall(r"[^\W_]+", t.lower()) for d, t in docs.items()}
    df = {}
    for w in words.values():
        for x in set(w):
            df[x] = df.get(x, 0) + 1
    scale = 8 * np.log2(max(2, len(docs)))
    idf = {x: near_dup.FLOOR + (1 - near_dup.FLOOR) * (1 - min(255, np.rint(8 * np.log2(n))) / scale) for x, n in df.items()}
    out = {}
    for d, w in words.items():
        times = {}
        for k in range(len(w) - 4):
            times[tuple(w[k : k + 5])] = times.get(tuple(w[k : k + 5]), 0) + 1
        if 0 < len(w) < 5:
            times[tuple(w)] = 1
        out[d] = {s: (1 + np.log(n)) * float(np.mean([idf[x] for x in s])) for s, n in times.items()}
    return out


def similar_pairs(sets, queries, low):
    """(a, b, similarity) of all pairs of a query and another text at `low` or more, through an inverted index."""
    index, weight = {}, {d: sum(s.values()) for d, s in sets.items()}
    for d, s in sets.items():
        for x in s:
            index.setdefault(x, []).append(d)
    for a in queries:
        both = {}
        for x, w in sets[a].items():
            for b in index[x]:
                both[b] = both.get(b, 0) + min(w, sets[b][x])
        for b, m in both.items():
            if a != b and m / (weight[a] + weight[b] - m) >= low:
                yield a, b, m / (weight[a] + weight[b] - m)


def test_recall_against_all_pairs(spark):
    """By the operator's own weights on sf0.01: every pair of 0.81 and more is in one class, and classes are what pairs of
    0.79 and more connect (the operator keeps weights in half precision)."""
    docs = {r.doc_id: r.text for r in spark.read.parquet("/root/testdata/sf0.01/documents.parquet").where("text is not null").collect()}
    found = {r.doc_id: r.class_id for r in near_dup.near_duplicates(spark.read.parquet("/root/testdata/sf0.01/documents.parquet")).collect()}
    pairs = list(similar_pairs(sets_by_hand(docs), docs, 0.79))
    assert len([p for p in pairs if p[2] >= 0.81]) > 20
    assert all(found[a] == found[b] for a, b, j in pairs if j >= 0.81)
    own = {d: d for d in docs}

    def root(d):
        while own[d] != d:
            d = own[d]
        return d

    same = {}
    for d, t in docs.items():
        same.setdefault(t, []).append(d)
    for a, b in [(a, b) for a, b, _ in pairs] + [(g[0], x) for g in same.values() for x in g[1:]]:
        a, b = sorted((root(a), root(b)))
        own[b] = a
    assert all(root(d) == root(c) for d, c in found.items() if d in docs)


def test_words_of_other_scripts(spark, texts):
    """Curly quotes, dashes and wide spaces separate, capitals of all alphabets are lowered, and Chinese characters are words."""
    chinese = "".join(chr(0x4E00 + 7 * k) for k in range(80))
    russian = " ".join(f"Слово{k}" for k in range(60))
    rows = [(1, chinese), (2, chinese[:70] + "好" + chinese[70:]), (3, russian), (4, russian.upper().replace(" ", " – ")), (5, "“a” b—c\u00a0d…e\u3000f g"), (6, "a b c d e f g"), (7, "".join(chr(0x4E00 + 7 * k + 3) for k in range(80)))]
    found = {r.doc_id: r.class_id for r in near_dup.near_duplicates(texts(rows)).collect()}
    assert found == {1: 1, 2: 1, 3: 3, 4: 3, 5: 5, 6: 5, 7: 7}


# --- 9 chat
def test_chat_links_and_orders(spark):
    rows = [
        (1, 0, "user", "hi", None, None, None, None),
        (1, 1, "assistant", None, "a", "add", '{"y": 2, "x": 1}', None),
        (1, 2, "assistant", None, "b", "add", '{"x": "$result:a", "y": 3}', None),
        (1, 3, "tool", "3", None, None, None, "a"),
        (1, 4, "tool", "3 again", None, None, None, "a"),
        (1, 5, "tool", "lost", None, None, None, "zz"),
        (1, 6, "assistant", None, "a", "add", '{"x": 1, "y": 1}', None),
        (1, 7, "assistant", None, "c", "add", '{"x": "$result:d", "y": 1}', None),
        (1, 8, "assistant", None, "d", "add", '{"x": "$result:c", "y": 1}', None),
        (1, 9, "assistant", None, None, "add", "no json", None),
        (2, 3, "tool", "early", None, None, None, "q"),
        (2, 5, "assistant", "q\"é", "q", "other", "{}", None),
        (None, None, None, None, None, None, None, None),
    ]
    df = spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string, call_id string, call_name string, call_arguments string, result_of string")
    schemas = {"add": {"properties": {"x": "integer", "y": "integer"}, "required": ["x", "y"]}, "other": {}}
    out = {(r.conv_id, r.turn): r for r in chat.link_calls(extended(df), schemas).collect()}
    assert len(out) == len(rows)
    status = {k: v.status for k, v in out.items()}
    assert status[1, 1] == "answered" and status[1, 2] == "unanswered" and status[1, 3] == "linked" and status[1, 4] == "repeated" and status[1, 5] == "orphan" and status[1, 6] == "repeated"
    assert out[1, 1].valid and not out[1, 2].valid and not out[1, 9].valid and out[2, 5].valid
    assert (out[1, 1].level, out[1, 2].level, out[1, 7].level, out[1, 8].level) == (0, 1, None, None)
    assert out[2, 3].place == 5 and out[2, 3].status == "linked"
    assert out[1, 1].line == '{"arguments":{"x":1,"y":2},"id":"a","name":"add","role":"assistant","status":"answered","turn":1}'
    assert out[None, None].kind == "message"
    assert chat.link_calls(df.limit(0), schemas).count() == 0


def levels_by_hand(calls):
    """calls: {id: (turn, result turn or None, ids it refers to)}: {id: (level, place)}."""
    out, left = {}, dict(calls)
    while True:
        ready = [c for c, (_, _, needs) in left.items() if not any(n in left for n in needs if n in calls)]
        if not ready:
            break
        for c in ready:
            turn, _, needs = left[c]
            known = [n for n in needs if n in calls]
            out[c] = (1 + max((out[n][0] for n in known), default=-1), max([turn, *(max(out[n][1], calls[n][1] or 0) for n in known)]))
        for c in ready:
            del left[c]
    return out | {c: (None, t) for c, (t, _, _) in left.items()}


@pytest.mark.parametrize("seed", range(3))
def test_chat_order_against_brute_force(spark, seed):
    rng = random.Random(seed)
    rows, want = [], {}
    for conv in range(8):
        n, calls = rng.randint(2, 9), {}
        turns = rng.sample(range(100), 2 * n)
        for k in range(n):
            needs = rng.sample(range(n + 1), rng.choice([0, 0, 1, 2])) if conv != 3 else [(k + 1) % n]
            answered = rng.random() < 0.7
            calls[k] = (turns[2 * k], turns[2 * k + 1] if answered else None, [x for x in needs if x != k])
            rows.append((conv, turns[2 * k], "assistant", None, str(k), f"tool{k}", json.dumps({"z": [f"$result:{x}" for x in calls[k][2]], "a": k}), None))
            if answered:
                rows.append((conv, turns[2 * k + 1], "tool", "x" * rng.choice([0, 5, 50_000]), None, None, None, str(k)))
        want |= {(conv, str(k)): v for k, v in levels_by_hand(calls).items()}
    schema = "conv_id bigint, turn bigint, role string, text string, call_id string, call_name string, call_arguments string, result_of string"
    schemas = {f"tool{k}": {"properties": {"a": "integer", "z": "array"}, "required": ["a"]} for k in range(0, 9, 2)}
    df = spark.createDataFrame(rows, schema)
    out = chat.link_calls(df, schemas).collect()
    assert {(r.conv_id, r.call_id): (r.level, r.place) for r in out if r.kind == "call"} == want
    for conv in range(8):
        order = sorted((r for r in out if r.conv_id == conv and r.level is not None), key=lambda r: (r.place, r.level, r.kind == "result", r.turn))
        seen = set()
        for r in order:
            if r.kind == "result":
                assert ("call", r.call_id) in seen
            else:
                args = json.loads(r.line)["arguments"]
                assert list(args) == ["a", "z"] and r.valid == (int(r.call_id) % 2 == 0)
                answers = {x.call_id for x in order if x.kind == "result"}
                assert all(("result" if n[8:] in answers else "call", n[8:]) in seen for n in args["z"] if any(x.call_id == n[8:] for x in order))
            seen.add((r.kind, r.call_id))
    many = schemas | {f"other{k}": {} for k in range(300)}
    assert sorted((r.conv_id, r.turn, str(r.valid), r.line) for r in chat.link_calls(df, many).collect()) == sorted((r.conv_id, r.turn, str(r.valid), r.line) for r in out)
    twice = chat.link_calls(df.unionByName(df), schemas).collect()
    assert sorted((r.conv_id, r.turn, r.kind, r.status, str(r.level), r.place, r.line) for r in twice) == sorted(2 * [(r.conv_id, r.turn, r.kind, r.status, str(r.level), r.place, r.line) for r in out])


def test_chat_joins_by_hash(spark):
    df = spark.read.parquet("/root/testdata/sf0.001/conversations.parquet")
    found = chat.link_calls(chat.conversations_as_calls(df), chat.REPLY_SCHEMA)
    plan = found._jdf.queryExecution().toString()
    assert "ShuffledHashJoin" in plan and "SortMergeJoin" not in plan and not re.search("Python|Arrow|Pandas", plan)


# --- 10 URLs
def test_url_rules_against_every_rule(spark):
    urls = ["http://a.Example.NET/en/1?x#y", "https://example.net/de/", "http://example.net", "http://net/", "http://x.org/fr/2", "http://x.org/frx", "http://example.com/de/1", "http://notexample.com/de/1", "http://www.cheap-pills.example.com/en/1", "x", "", None, "http://host.net?q=/en/", "ftp://a://b.net/", "HTTP://SPAM-FARM.example.org", "http://cheap-pillsx.example.com/"]
    df = spark.createDataFrame(list(enumerate(urls)), "page_id int, url string")
    found = {r.page_id: r for r in url_filter.filter_urls(df.withColumn("host", F.lit(1))).collect()}
    for k, u in enumerate(urls):
        m = re.match(r"(?s)^.*?://([^/?#]*)([^?#]*)", u or "")
        host, path = (m[1].lower(), m[2]) if m else ("", "")
        fit = [r for r in url_filter.SITE_RULES + url_filter.WORD_RULES if re.search(r.pattern, host + path)]
        best = min(fit, key=lambda r: (not r.explicit, -r.rank), default=None)
        assert (found[k].host, found[k].path) == (host, path)
        assert (found[k].rule, found[k].verdict) == ((best.name if best and best.explicit else None), best.verdict if best else "allow")
    assert found[3].rule == "net/" and found[2].rule is None and found[0].rule == "example.net/en/" and found[8].verdict == "block"
    assert url_filter.filter_urls(df.limit(0)).count() == 0
    rows = lambda x: sorted(map(tuple, x.collect()), key=str)
    long = df.unionByName(spark.createDataFrame([(50, "http://casino.example.org/" + "a/" * 50_000), (50, "http://x.net/"), (50, "http://x.net/")], "page_id int, url string"))
    assert rows(url_filter.filter_urls(long, plan_rules=0)) == rows(url_filter.filter_urls(long)) and rows(url_filter.filter_urls(long.limit(0), plan_rules=0)) == []
    none = url_filter.Rule("any", "block", "q", (), 1)
    more = url_filter.SITE_RULES + url_filter.WORD_RULES + (none,) + tuple(url_filter.host_word_rule(f"word{k}-x") for k in range(3000))
    some = long.unionByName(spark.createDataFrame([(60, "http://word77-x.example.org/"), (61, "http://host/q"), (62, "http://word2999-x.org/fr/")], "page_id int, url string"))
    found = {r.page_id: (r.rule, r.verdict) for r in url_filter.filter_urls(some, rules=more).where("page_id >= 60").collect()}
    assert found == {60: (None, "block"), 61: (None, "block"), 62: ("org/fr/", "allow")}
    assert url_filter.filter_urls(df, rules=()).where("verdict <> 'allow' OR rule IS NOT NULL").count() == 0
