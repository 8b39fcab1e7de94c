"""Language identification by rank-order profiles of character n-grams.

A text is lower-cased, everything but letters becomes one space, and its runs of
one to three characters are counted. A language's profile holds the most frequent
n-grams of its training texts, in order; a text's own profile likewise. The
distance of the two adds, over the text's n-grams, how far each stands from its
place in the language's order, and the profile's size where it has none there.

An n-gram packs into one 63-bit number (21 bits a character), so counting is a sort
in numpy. Training counts every whole training text, sums in each task before the
shuffle, and keeps the first ranks; what is broadcast is languages x profile size.

Defined results: null text or no letter: `und`, score 0. Ties go to the smaller
language name, ties of n-gram counts to the smaller key. No training rows: all `und`.
Extra columns are kept by `classify`; one with the name of a
result gives way to it. Texts are counted in
segments, so memory doesn't grow with the longest."""

from __future__ import annotations

import functools
import sys

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import extended, release, slices, texts, without

PROFILE_SIZE = 400
SEGMENT = 1 << 20
PART_BYTES = 2 << 20
#: Entries of partial training counts that a task holds before it hands them on.
HELD = 1_000_000


@functools.cache
def _letters() -> np.ndarray:
    return np.fromiter((chr(i).isalpha() for i in range(sys.maxunicode + 1)), bool, sys.maxunicode + 1)


#: Between texts that are counted together: no n-gram goes across.
APART = " \0 "


def codes(text: str, several: bool = False) -> np.ndarray:
    """Letters of the lower-cased text as code points, anything else as a space; with several, 0 stands between texts."""
    c = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.int64)
    return np.where(_letters()[c] | (c == 0), c, 32) if several else np.where(_letters()[c], c, 32)


def _keys(c: np.ndarray, several: bool = False) -> np.ndarray:
    two = c[:-1] << 21 | c[1:]
    three = two[:-1] << 21 | c[2:]
    if several:
        near = (c[:-1] > 0) & (c[1:] > 0)
        three, two, c = three[near[:-1] & (c[2:] > 0)], two[near], c[c > 0]
    return np.concatenate((c[c != 32], two, three))


def _counted(keys: np.ndarray, n: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Distinct keys in order, with counts."""
    if n is None:
        keys = np.sort(keys)
        first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1]))) if len(keys) else np.zeros(0, np.int64)
        return keys[first], np.diff(np.append(first, len(keys)))
    order = np.argsort(keys, kind="stable")
    keys, n = keys[order], n[order]
    first = np.flatnonzero(np.concatenate(([True], keys[1:] != keys[:-1]))) if len(keys) else np.zeros(0, np.int64)
    return keys[first], np.add.reduceat(n, first) if len(first) else n


def together(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """n-gram keys of short texts and their counts, added up."""
    c = np.concatenate(([32], codes(APART.join(t.replace("\0", " ") for t in texts), True), [32])).astype(np.int64)
    return _counted(_keys(c[np.concatenate(([True], (c[1:] != 32) | (c[:-1] != 32)))], True))


def ngrams(text: str) -> tuple[np.ndarray, np.ndarray]:
    """Distinct n-gram keys of a text and their counts; none without a letter."""
    tail, total = np.array([32]), None
    for i in range(0, max(len(text), 1), SEGMENT):
        c = np.concatenate((tail, codes(text[i : i + SEGMENT]), [32] if i + SEGMENT >= len(text) else ())).astype(np.int64)
        c = c[np.concatenate(([True], (c[1:] != 32) | (c[:-1] != 32)))]  # runs of spaces as one
        keys, n = _counted(_keys(c))
        if i:  # less what the segment before has counted
            before, k = _counted(_keys(tail))
            n[np.searchsorted(keys, before)] -= k
            keys, n = keys[n > 0], n[n > 0]
        total = (keys, n) if total is None else _counted(np.concatenate((total[0], keys)), np.concatenate((total[1], n)))
        tail = c[-2:]
    return total


def _count_languages(batches):
    held: dict[str, list] = {}

    def out():
        for lang, parts in held.items():
            keys, n = _counted(np.concatenate([k for k, _ in parts]), np.concatenate([n for _, n in parts]))
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(keys), pa.string()), pa.array(keys), pa.array(n)], ["lang", "key", "n"])
        held.clear()

    for batch in (part for whole in batches for part in slices(whole, 1, PART_BYTES)):
        by_lang: dict[str, list[str]] = {}
        for lang, text in zip(batch.column(0).to_pylist(), texts(batch.column(1)), strict=True):
            by_lang.setdefault(lang, []).append(text)
        for lang, group in by_lang.items():
            at = 0
            while at < len(group):  # texts side by side, up to a segment at once
                size, to = 0, at
                while to < len(group) and (to == at or size + len(group[to]) < SEGMENT):
                    size += len(group[to])
                    to += 1
                held.setdefault(lang, []).append(together(group[at:to]) if to - at > 1 else ngrams(group[at]))
                at = to
            if len(held[lang]) > 8:
                parts = held[lang]
                held[lang] = [_counted(np.concatenate([k for k, _ in parts]), np.concatenate([n for _, n in parts]))]
        if sum(len(k) for parts in held.values() for k, _ in parts) > HELD:
            yield from out()
    yield from out()
    release()


class Profiles:
    """Ranks of every language's n-grams: keys in order, a row of ranks for each language."""

    def __init__(self, ranked: dict[str, list[int]], size: int):
        self.langs, self.size = sorted(ranked), size
        self.keys = np.unique(np.array([k for x in ranked.values() for k in x], np.int64))
        self.ranks = np.full((len(self.keys) + 1, len(self.langs)), -1, np.int64)  # the last row: in no profile
        for j, lang in enumerate(self.langs):
            self.ranks[np.searchsorted(self.keys, ranked[lang]), j] = np.arange(len(ranked[lang]))

    def predict(self, text: str) -> tuple[str, float]:
        keys, n = ngrams(text)
        if not len(keys) or not self.langs:
            return "und", 0.0
        keys = keys[np.argsort(-n, kind="stable")[: self.size]]
        at = np.searchsorted(self.keys, keys)
        at[at == len(self.keys)] = 0
        at = np.where(self.keys[at] == keys, at, len(self.keys))
        ranks = self.ranks[at]
        away = np.where(ranks < 0, self.size, np.abs(ranks - np.arange(len(keys))[:, None])).sum(axis=0)
        best = int(np.argmin(away))
        return self.langs[best], 1 - float(away[best]) / (self.size * len(keys))


def train(docs: DataFrame, size: int = PROFILE_SIZE, text_col: str = "text", lang_col: str = "lang") -> Profiles:
    """Profiles of the languages in docs; rows without language take no part."""
    rows = docs.filter(F.col(lang_col).isNotNull()).select(F.col(lang_col).cast("string").alias("lang"), F.col(text_col).alias("text"))
    counts = rows.mapInArrow(_count_languages, "lang string, key long, n long").groupBy("lang", "key").agg(F.sum("n").alias("n"))
    order = Window.partitionBy("lang").orderBy(F.desc("n"), "key")
    first = counts.withColumn("rank", F.row_number().over(order)).filter(F.col("rank") <= size)
    ranked: dict[str, list] = {}
    for row in first.toLocalIterator():  # languages x size rows
        ranked.setdefault(row.lang, []).append((row["rank"], row.key))
    return Profiles({lang: [k for _, k in sorted(x)] for lang, x in ranked.items()}, size)


def classify(docs: DataFrame, profiles: Profiles, text_col: str = "text", names: tuple[str, str] = ("lang_pred", "score")) -> DataFrame:
    """docs with the language predicted and its score, under these names."""
    docs = without(docs, *names)
    held, at = docs.sparkSession.sparkContext.broadcast(profiles), docs.columns.index(text_col)

    def predict(batches):
        model = held.value
        for batch in (part for whole in batches for part in slices(whole, at, PART_BYTES)):
            said = [model.predict(x) for x in texts(batch.column(at))]
            yield pa.RecordBatch.from_arrays(
                [*batch.columns, pa.array([x for x, _ in said], pa.string()), pa.array([x for _, x in said], pa.float64())],
                [*batch.schema.names, *names],
            )
        release()

    return docs.mapInArrow(predict, extended(docs.schema, f"`{names[0]}` string, `{names[1]}` double"))
