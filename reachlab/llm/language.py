"""Language identification in two steps: the family first, then the language within it.

Texts become frequencies of hashed letter trigrams (square root, unit length). Linear support vector machines, one per
family against the rest, choose the family; within it one machine for each pair of languages votes. The machines are
trained here, on a sample of labelled rows whose size has a documented bound. They only weigh the learned languages
against each other, so the score is another measure: how well the text's trigrams fit the chosen language's texts.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pandas as pd
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from reachlab.llm.common import release

#: Bits of a trigram's bucket.
BITS = 12
#: Labelled rows taken per language for training, at most.
PER_LANGUAGE = 600
UNKNOWN = "und"
#: Which languages are closely related. A language that is not here is a family of its own.
FAMILIES = {
    "germanic": ("en", "de", "nl", "af", "sv", "da", "no", "nb", "nn", "is", "fy", "lb", "yi"),
    "romance": ("fr", "es", "it", "pt", "ro", "ca", "gl", "oc", "la"),
    "slavic": ("ru", "uk", "be", "bg", "mk", "sr", "hr", "bs", "sl", "cs", "sk", "pl"),
    "uralic": ("fi", "et", "hu"),
    "turkic": ("tr", "az", "kk", "uz", "ky", "tk"),
    "indic": ("hi", "mr", "ne", "bn", "gu", "pa", "ur"),
}
#: Share of a language's trigrams that may be any: no trigram, however rare, costs a text more than its 6 bits.
ANY_SHARE = 1 / 64
_LETTER = regex.compile(r"\p{L}")
_SPACE = bytes(c if c >= 128 or chr(c).isalpha() else 32 for c in range(256))
_AT_ONCE = 1 << 22


def family_of(lang: str) -> str:
    return next((f for f, members in FAMILIES.items() if lang in members), lang)


def trigram_counts(text: str) -> np.ndarray:
    counts = np.zeros(1 << BITS, np.float64)
    raw = np.frombuffer((" " + text.lower() + " ").encode("utf-8", "surrogatepass").translate(_SPACE), np.uint8)
    for at in range(0, len(raw), _AT_ONCE):
        x = raw[at : at + _AT_ONCE + 2]
        blank = x == 32
        x = x[~(blank & np.concatenate(([False], blank[:-1])))].astype(np.uint32)
        if len(x) > 2:
            code = (x[:-2] * np.uint32(66049) + x[1:-1] * np.uint32(257) + x[2:]) * np.uint32(2654435761)
            counts += np.bincount(code >> np.uint32(32 - BITS), minlength=1 << BITS)
    return counts


def features(texts: list[str]) -> np.ndarray:
    x = np.stack([trigram_counts(t) for t in texts]) if texts else np.zeros((0, 1 << BITS))
    return np.sqrt(x / np.maximum(1, x.sum(axis=1, keepdims=True))).astype(np.float32)


def _machine(x: np.ndarray, y: np.ndarray, c: float = 20.0, rounds: int = 150) -> np.ndarray:
    """Weights and bias of a linear machine with squared hinge loss, by accelerated gradient descent; y is -1 or 1."""
    x = np.hstack([x, np.ones((len(x), 1), np.float32)])
    weight = np.where(y > 0, 1 / max(1, (y > 0).sum()), 1 / max(1, (y < 0).sum())).astype(np.float32) / 2
    step = np.float32(1 / (1 + 4 * c))
    w = v = np.zeros(x.shape[1], np.float32)
    for k in range(rounds):
        slack = np.maximum(0, 1 - y * (x @ v))
        new = v - step * (v - 2 * c * (x.T @ (weight * y * slack)))
        v, w = new + np.float32(k / (k + 3)) * (new - w), new
    return w


def _gains(x: np.ndarray, n: int) -> np.ndarray:
    """Bits by which each trigram is likelier in texts like x (n trigrams in all) than by chance. Half a trigram more in
    every bucket: what few texts don't have says little."""
    size = x.shape[1]
    likely = (n * (x * x).mean(axis=0) + 0.5) / (n + 0.5 * size)
    return np.log2((1 - ANY_SHARE) * size * likely + ANY_SHARE).astype(np.float32)


@dataclass
class Discriminator:
    """families[k] has languages[k]; one column of `weights` per family, then per pair of languages within a family. One
    column of `gains` per language, in the order of the families."""

    families: list[str]
    languages: list[list[str]]
    pairs: list[tuple[int, int, int]]
    weights: np.ndarray
    gains: np.ndarray

    @classmethod
    def fit(cls, texts: list[str], langs: list[str]) -> Discriminator:
        x, lang = features(texts), np.asarray(langs, object)
        families = sorted({family_of(v) for v in langs})
        languages = [sorted({v for v in langs if family_of(v) == f}) for f in families]
        family = np.asarray([family_of(v) for v in langs], object)
        columns, pairs = [], []
        for f in families:
            columns.append(_machine(x, np.where(family == f, 1, -1).astype(np.float32)) if len(families) > 1 else np.zeros(x.shape[1] + 1, np.float32))
        for k, own in enumerate(languages):
            for a, b in combinations(range(len(own)), 2):
                rows = (lang == own[a]) | (lang == own[b])
                columns.append(_machine(x[rows], np.where(lang[rows] == own[a], 1, -1).astype(np.float32)))
                pairs.append((k, a, b))
        weights = np.stack(columns, axis=1) if columns else np.zeros((x.shape[1] + 1, 0), np.float32)
        length = np.asarray([len(t) for t in texts])
        gains = [_gains(x[lang == v], int(length[lang == v].sum())) for own in languages for v in own]
        return cls(families, languages, pairs, weights, np.stack(gains, axis=1))

    def predict(self, texts: list[str]) -> tuple[list[str], list[float]]:
        """The language of each text, and its score: with r the mean (geometric) of how many times likelier than by chance
        its trigrams are in that language, r / (1 + r). It does not depend on what other languages there are."""
        x = features(texts)
        margins = x @ self.weights[:-1] + self.weights[-1]
        near = 1 / (1 + np.exp(-4 * np.clip(margins, -20, 20)))
        fit = 1 / (1 + np.exp2(-((x * x) @ self.gains).astype(np.float64)))
        n, first = len(self.families), np.cumsum([0, *map(len, self.languages)])
        names, scores = [], []
        for m, close in zip(near, fit, strict=True):
            k = int(m[:n].argmax())
            own = self.languages[k]
            votes = np.zeros(len(own))
            for (f, a, b), p in zip(self.pairs, m[n:], strict=True):
                if f == k:
                    votes[a] += p
                    votes[b] += 1 - p
            best = int(votes.argmax())
            names.append(own[best])
            scores.append(float(close[first[k] + best]))
        return names, scores


def held_out(id_col: str = "doc_id") -> Column:
    """The third of the rows that nothing is learned from: crc32 of the id as text, modulo 3, is 1."""
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 3 == 1, F.lit(False))


def train(df: DataFrame, text_col: str = "text", lang_col: str = "lang", usable: Column | None = None, per_language: int = PER_LANGUAGE, order: str = "doc_id") -> Discriminator | None:
    """Fit on at most `per_language` rows of each language, chosen by a hash; None if there is no labelled row with a letter."""
    rows = df.where(F.col(lang_col).isNotNull() & F.col(text_col).rlike(r"\p{L}"))
    rows = rows.where(usable) if usable is not None else rows
    draw = F.pmod(F.xxhash64(F.col(order), F.lit("language sample")), F.lit(1 << 30)) / float(1 << 30)
    known = rows.groupBy(lang_col).count().collect()
    share = F.create_map(*[x for r in known for x in (F.lit(r[0]), F.lit(min(1.0, 2.0 * per_language / r[1])))]) if known else None
    if share is None:
        return None
    found = rows.where(draw < share[F.col(lang_col)]).select(F.col(lang_col).alias("lang"), F.col(text_col).alias("text"), draw.alias("draw"))
    best = found.groupBy("lang").agg(F.slice(F.array_sort(F.collect_list(F.struct("draw", "text"))), 1, per_language).alias("s"))
    sample = best.select("lang", F.explode("s.text").alias("text")).collect()
    sample = sorted((r["lang"], r["text"]) for r in sample)
    return Discriminator.fit([t for _, t in sample], [v for v, _ in sample]) if sample else None


def identify(df: DataFrame, model: Discriminator | None, text_col: str = "text", keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """lang_pred and score (0 to 1) for every row, from its whole text alone.

    Null text, text without a letter, and any text where nothing could be learned get `und` with score 0. Each row is
    judged by itself, so repeated rows get equal values; extra columns are not read.
    """
    schema = T.StructType([df.schema[c] for c in keep] + [T.StructField("lang_pred", T.StringType()), T.StructField("score", T.DoubleType())])

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for b in batches:
            for at in range(0, len(b), 500):
                part = b.iloc[at : at + 500].reset_index(drop=True)
                out = part.iloc[:, :-1].copy()
                names, scores = [UNKNOWN] * len(part), [0.0] * len(part)
                able = [k for k, t in enumerate(part.iloc[:, -1]) if model is not None and t and _LETTER.search(t)]
                for k, v, s in zip(able, *model.predict([part.iloc[k, -1] for k in able]), strict=True) if able else ():
                    names[k], scores[k] = v, s
                out["lang_pred"], out["score"] = names, scores
                yield out

    return df.select(*keep, df[text_col].alias("__text")).mapInPandas(run, schema)


def keep_identified(df: DataFrame, model: Discriminator, min_score: float, text_col: str = "text") -> DataFrame:
    """The rows whose text has a letter and whose language scores at least min_score, all columns as they are."""
    at = df.columns.index(text_col)

    def run(batches: Iterator) -> Iterator:
        import pyarrow as pa

        for b in batches:
            for low in range(0, len(b), 500):
                part = b.slice(low, 500)
                texts = part.column(at).to_pylist()
                able = [k for k, t in enumerate(texts) if t and _LETTER.search(t)]
                keep = np.zeros(len(texts), bool)
                keep[able] = np.asarray(model.predict([texts[k] for k in able])[1]) >= min_score if able else False
                yield part.filter(pa.array(keep))
        release()

    return df.mapInArrow(run, df.schema)
