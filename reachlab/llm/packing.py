"""Packing of token sequences by the sum-of-squares rule.

A document's ids are cut into whole windows and a remainder. A remainder goes to the open window whose fill level makes
the sum, over all levels, of the squared number of windows at that level smallest; the counts are kept in an array
indexed by level. Windows close when they are full, at any time. The few that are open at the end of a partition are run
together, and the very last rest becomes sequences whose lengths are powers of two, so nothing is padded. Each
partition packs what it has read: no shuffle, and memory bounded by the open windows.
"""

from __future__ import annotations

import json
import os
import re
import zlib
from bisect import insort
from collections.abc import Iterator

import numpy as np
from reachlab import _tokenizer_assets
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema as pa_schema

from reachlab.llm.common import release

WINDOW = 4096
END_ID = 2
#: Fill levels of a window, and what cutting a piece counts in the sum of squares.
LEVELS, SPLIT = 64, 4
ROWS_AT_ONCE = 300
#: Characters that are cut into words at once; some 15 bytes of arrays for each.
AT_ONCE = 2_000_000
#: Words that an encoder knows at most, besides those of the texts at hand; about 150 bytes each.
MAX_WORDS = 600_000
VOCABULARY = "word_bpe_49k.json"

PIECES = [
    T.StructField("start", T.LongType()),
    T.StructField("length", T.LongType()),
    T.StructField("ids_crc32", T.LongType()),
    T.StructField("doc_tokens", T.LongType()),
    T.StructField("sequence_id", T.LongType()),
    T.StructField("offset", T.LongType()),
]


class WordEncoder:
    """Ids of whole texts as little-endian 32-bit bytes, by a word-level tokenizer file of the tokenizers library.

    The tokenizer never merges across words or white space, so a text's ids are those of its words in a row. Texts of
    plain Latin characters are cut into words here, many texts at a time, in arrays over their UTF-8 bytes. Each
    different word is looked up once in a dictionary; new ones go to the library, without the steps before its merges,
    which would leave them as they are. Any other text goes to the library whole.
    """

    #: After lower-casing: characters that the short split below treats exactly as the tokenizer's own pattern.
    _plain = re.compile("[\t\n\r -~¡-©«-±´¶-¸»¿ß-ſ‐-‧€]*")
    #: Of the bytes of such characters: white space 0, letters 1, digits 2, others 3 (÷ aside). Later bytes follow the first.
    _kinds = np.full(256, 3, np.uint8)
    _kinds[list(b"\t\n\r ")] = 0
    _kinds[list(b"abcdefghijklmnopqrstuvwxyz\xc3\xc4\xc5")] = 1
    _kinds[list(b"0123456789")] = 2

    def __init__(self, path: str, max_words: int):
        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")  # a task has one core
        from tokenizers import Tokenizer

        self.max_words = max_words
        self.tokenizer = Tokenizer.from_file(path)
        #: The same merges, for lower-case words with a space between.
        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        steps = [{"type": "WhitespaceSplit"}, next(s for s in spec["pre_tokenizer"]["pretokenizers"] if s["type"] == "ByteLevel")]
        spec |= {"normalizer": None, "added_tokens": [], "pre_tokenizer": {"type": "Sequence", "pretokenizers": steps}}
        self.merger = Tokenizer.from_str(json.dumps(spec))
        self.merger.model._resize_cache(0)  # a word comes here once
        vocabulary = self.tokenizer.get_vocab()
        self.ends = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends[[i for w, i in vocabulary.items() if w.endswith("</w>")]] = True
        #: Strings that the tokenizer takes out of a text before anything else.
        self.special = [t.content for t in self.tokenizer.get_added_tokens_decoder().values()]
        #: Ids of words met since half of max_words were known, and of those before; words met again are kept.
        self.known: dict[str, bytes] = {}
        self.older: dict[str, bytes] = {}

    @staticmethod
    def _ids(tokenizer, text: str) -> np.ndarray:
        return np.asarray(tokenizer.encode_batch_fast([text], add_special_tokens=False)[0].ids, "<u4")

    def _whole(self, text: str) -> np.ndarray:
        return self._ids(self.tokenizer, text)

    def _look_up(self, words: list[str]) -> list[bytes]:
        """Ids of each of these different words."""
        if len(self.known) > self.max_words // 2:
            self.known, self.older = {}, self.known
        known, older = self.known, self.older
        found, new = list(map(known.get, words)), []
        for k in [k for k, ids in enumerate(found) if ids is None]:
            w = words[k]
            if (ids := older.get(w)) is None:
                new.append(k)
            else:
                found[k] = known[w] = ids
        for at in range(0, len(new), 200):
            part = [words[k] for k in new[at : at + 200]]
            ids = self._ids(self.merger, " ".join(part))
            raw, stop = ids.tobytes(), (4 * (np.flatnonzero(self.ends[ids]) + 1)).tolist()
            if len(stop) == len(part):
                each = list(map(raw.__getitem__, map(slice, [0, *stop[:-1]], stop)))
            else:
                each = [self._whole(w).tobytes() for w in part]
            known.update(zip(part, each, strict=True))
            for k, own in zip(new[at : at + 200], each, strict=True):
                found[k] = own
        return found

    def _cut(self, low: list[str]) -> tuple[pa.StringArray, np.ndarray]:
        """Words of plain lower-case texts in a row, and how many there are up to the end of each text.

        A word is a run of letters, a digit or a run of other characters; an apostrophe that begins one may take letters.
        """
        raw = [x.encode() for x in low]
        b = np.frombuffer(b" ".join([*raw, b"   "]), np.uint8)
        kind = self._kinds[b]
        later = np.flatnonzero((b & 0xC0) == 0x80)
        for _ in range(2 if len(later) else 0):  # three bytes at most
            kind[later] = kind[later - 1]
        signs = later[(b[later] == 0xB7) & (b[later - 1] == 0xC3)]  # ÷ among the letters of its first byte
        kind[signs] = kind[signs - 1] = 3
        begins = kind == 2
        begins[0] = True
        begins[1:] |= kind[1:] != kind[:-1]
        used = kind != 0
        begins &= used
        marks = np.flatnonzero(b == ord("'"))
        marks = marks[begins[marks]]
        one, two = b[marks + 1], b[marks + 2]
        short = (one == ord("s")) | (one == ord("t")) | (one == ord("m")) | (one == ord("d"))
        long = ((one == ord("r")) | (one == ord("v"))) & (two == ord("e")) | (one == ord("l")) & (two == ord("l"))
        for at, size in ((marks[short], 2), (marks[long], 3)):
            begins[at + 1] = False
            begins[at + size] = used[at + size]
        data, offsets = b[used], np.flatnonzero(begins[used])
        words = pa.StringArray.from_buffers(len(offsets), pa.py_buffer(np.append(offsets, len(data)).astype(np.int32)), pa.py_buffer(data))
        return words, np.searchsorted(np.flatnonzero(begins), np.cumsum([len(x) + 1 for x in raw]))

    def _plain_ids(self, low: list[str]) -> list[bytes]:
        words, upto = self._cut(low)
        coded = words.dictionary_encode()
        which = coded.indices.to_numpy()
        found = self._look_up(coded.dictionary.to_numpy(zero_copy_only=False).tolist())
        ids = np.frombuffer(b"".join(found), "<u4")
        size = np.fromiter(map(len, found), np.int64, len(found)) // 4
        first, n = (np.cumsum(size) - size)[which], size[which]
        ends = np.append(0, np.cumsum(n))
        raw = ids[np.repeat(first - ends[:-1], n) + np.arange(ends[-1])].tobytes()
        stop = (4 * ends[upto]).tolist()
        return list(map(raw.__getitem__, map(slice, [0, *stop[:-1]], stop)))

    def _parts(self, low: str) -> list[str]:
        """A text cut at white space into parts of about AT_ONCE characters, if it is longer."""
        parts, at = [], 0
        while len(low) - at > AT_ONCE and (space := self._space.search(low, at + AT_ONCE)):
            parts.append(low[at : space.start()])
            at = space.start()
        return [*parts, low[at:]]

    _space = re.compile("[\t\n\r ]")

    def encode_all(self, texts: list[str]) -> list[bytes]:
        """Ids of each text; of plain texts, so many are cut into words together as AT_ONCE characters hold."""
        out: list[list[bytes]] = [[] for _ in texts]
        rows: list[int] = []
        group: list[str] = []
        room = AT_ONCE

        def flush() -> None:
            for k, ids in zip(rows, self._plain_ids(group), strict=True):
                out[k].append(ids)
            rows.clear()
            group.clear()

        for k, t in enumerate(texts):
            low = t.lower()
            if not self._plain.fullmatch(low) or any(m in t for m in self.special):
                out[k].append(self._whole(t).tobytes())
                continue
            for part in self._parts(low):
                if len(part) > room and group:
                    flush()
                    room = AT_ONCE
                rows.append(k)
                group.append(part)
                room -= len(part)
        if group:
            flush()
        return [ids[0] if len(ids) == 1 else b"".join(ids) for ids in out]

    def __call__(self, text: str) -> bytes:
        return self.encode_all([text])[0]


_ENCODERS: dict[str, WordEncoder] = {}


def encoder(path: str, max_words: int = MAX_WORDS) -> WordEncoder:
    """One for each worker process, so that tasks find the words of earlier ones."""
    if path not in _ENCODERS:
        _ENCODERS[path] = WordEncoder(path, max_words)
        release()
    _ENCODERS[path].max_words = max_words
    return _ENCODERS[path]


class SumOfSquares:
    """Open windows by fill level, and the number of windows at each level in an array.

    A level is a LEVELS-th of the window. A piece goes where the sum of the squared numbers grows least: to a window it
    fits in, to a new one, or, cut, to one that it fills, the rest of it to a window of its own; a cut counts SPLIT more,
    so pieces are cut only where windows of one level pile up. With it no level holds more than a few windows, whatever
    the sizes. A window whose room is at most the slack is topped up by the head of the next piece that is longer.
    Pieces are (row, start, ids as bytes, number of ids of the row).
    """

    def __init__(self, window: int = WINDOW, levels: int = LEVELS, split: int = SPLIT):
        self.window, self.split = window, split
        self.grain, self.slack = max(1, window // levels), window // 16
        self.count = [0] * (window // self.grain + 1)
        #: Windows (fill, number, pieces) of each level, the emptiest first, and the levels that have any.
        self.at_level: list[list[tuple]] = [[] for _ in self.count]
        self.levels: list[int] = []
        self.made = 0
        #: Windows nearly full, the one with the least room last.
        self.nearly: list[tuple] = []

    @property
    def n_open(self) -> int:
        return sum(self.count) + len(self.nearly)

    def choose(self, size: int) -> tuple[int, int]:
        """(level, change of the sum of squares) of the best place; level -1 is a new window. Among equals the fullest."""
        count, grain, window, at_level = self.count, self.grain, self.window, self.at_level
        nearly = window - self.slack  # from this fill on a window is at no level
        best, where = 0 if size >= nearly else 2 * count[size // grain] + 1, -1
        for level in self.levels:
            fill = at_level[level][0][0] + size
            change = 1 - 2 * count[level]
            if fill > window:
                fill -= window
                change += self.split
            if fill < nearly:
                to = fill // grain
                change += 2 * count[to] + 1 - 2 * (to == level)
            if change <= best:
                best, where = change, level
        return where, best

    def place(self, piece: tuple) -> list[list]:
        """Windows that are full now."""
        row, start, ids, n = piece
        full: list[list] = []
        while self.nearly and len(ids) >= 4 * (self.window - self.nearly[-1][0]):
            fill, _, pieces = self.nearly.pop()
            room = self.window - fill
            pieces.append((row, start, ids[: 4 * room], n))
            full.append(pieces)
            start, ids = start + room, ids[4 * room :]
            if not ids:
                return full
        level, _ = self.choose(len(ids) // 4)
        fill, pieces = 0, []
        if level >= 0:
            fill, _, pieces = self.at_level[level].pop(0)
            self.count[level] -= 1
            if not self.count[level]:
                self.levels.remove(level)
        if fill + len(ids) // 4 > self.window:
            room = self.window - fill
            pieces.append((row, start, ids[: 4 * room], n))
            full.append(pieces)
            fill, pieces, start, ids = 0, [], start + room, ids[4 * room :]
        fill += len(ids) // 4
        pieces.append((row, start, ids, n))
        self.made += 1
        if fill == self.window:
            full.append(pieces)
        elif fill >= self.window - self.slack:
            insort(self.nearly, (fill, self.made, pieces))
        else:
            to = fill // self.grain
            insort(self.at_level[to], (fill, self.made, pieces))
            self.count[to] += 1
            if self.count[to] == 1:
                insort(self.levels, to)
        return full

    def finish(self) -> list[list]:
        """What is open at the end, a few windows: run together, the fullest first, into full ones; the last rest is cut
        into powers of two."""
        left = sorted([*self.nearly, *(w for level in self.at_level for w in level)], key=lambda w: -w[0])
        pieces = [p for w in left for p in w[2]][::-1]
        whole, rest = divmod(sum(w[0] for w in left), self.window)
        sizes = [self.window] * whole + [1 << b for b in range(rest.bit_length() - 1, -1, -1) if rest >> b & 1]
        out: list[list] = []
        for room in sizes:
            window: list = []
            while room:
                row, start, ids, n = pieces.pop()
                part = ids[: 4 * room]
                window.append((row, start, part, n))
                room -= len(part) // 4
                if len(part) < len(ids):
                    pieces.append((row, start + len(part) // 4, ids[len(part) :], n))
            out.append(window)
        self.__init__(self.window, len(self.count) - 1, self.split)
        return out


def pack_sequences(df: DataFrame, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",), tokenizer_path: str | None = None, window: int = WINDOW, end_id: int = END_ID, levels: int = LEVELS, max_words: int = MAX_WORDS, keep_ids: bool = False) -> DataFrame:
    """One row per piece: where its ids lie in the document and in which sequence, at which offset.

    Null text counts as empty: a document of the end id alone. Every id lies in exactly one piece, offsets in a sequence
    have no gap, and only sequences of the window's length or a power of two arise, so nothing is padded. Rows with
    equal ids pack as separate documents; an empty table gives no rows. With keep_ids the ids follow as array<int>.
    Sequence ids are unique in the result and the same when a lost task runs again: partition number, then a counter.
    """
    path = tokenizer_path or _tokenizer_assets.path(VOCABULARY)
    schema = T.StructType([df.schema[c] for c in keep] + PIECES + [T.StructField("ids", T.ArrayType(T.IntegerType()))] * keep_ids)
    names = [f.name for f in schema.fields]
    width = len(keep)

    arrow = pa_schema(schema)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, open_windows = encoder(path, max_words), SumOfSquares(window, levels)
        end, first, made = np.asarray([end_id], "<u4").tobytes(), TaskContext.get().partitionId() << 36, 0

        def rows_of(windows: list[list]) -> pa.RecordBatch:
            nonlocal made
            columns: list[list] = [[] for _ in names]
            for w in windows:
                offset = 0
                for row, start, ids, n in w:
                    size = len(ids) // 4
                    values = (*row, start, size, zlib.crc32(ids), n, first + made, offset, *([np.frombuffer(ids, "<u4").astype(np.int32)] * keep_ids))
                    for c, v in zip(columns, values, strict=True):
                        c.append(v)
                    offset += size
                made += 1
            return pa.record_batch([pa.array(c, f.type) for c, f in zip(columns, arrow, strict=True)], schema=arrow)

        for whole_batch in batches:
            for at_row in range(0, len(whole_batch), ROWS_AT_ONCE):
                b = whole_batch.slice(at_row, ROWS_AT_ONCE)
                kept = [b.column(k).to_pylist() for k in range(width)]
                full: list[list] = []
                for k, ids in enumerate(encode.encode_all([t or "" for t in b.column(width).to_pylist()])):
                    ids += end
                    row, n = tuple(c[k] for c in kept), len(ids) // 4
                    whole = n // window * window
                    full += [[(row, at, ids[4 * at : 4 * (at + window)], n)] for at in range(0, whole, window)]
                    if whole < n:
                        full += open_windows.place((row, whole, ids[4 * whole :], n))
                yield rows_of(full)
        yield rows_of(open_windows.finish())
        release()

    return df.select(*keep, df[text_col].alias("__text")).mapInArrow(run, schema)
