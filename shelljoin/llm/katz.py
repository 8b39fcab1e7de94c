"""Language-model scores by Katz backoff over word sequences of up to `order` words.

Counts of up to `k` are discounted by Good-Turing, each order with its own counts of
counts; what they give up goes to unseen successors in proportion to the order below,
with backoff weights that make each context's probabilities add to one. The last order
keeps a share for all unknown words together. Histories are padded with a start mark.

The count tables are partitioned by hash and never leave their partitions. A chunk
is some megabytes of a task's texts, stored as word numbers. It sends its distinct
words, then, order by order, its distinct sequences, each to the partition that holds
it, and gets the counts back: so each order costs messages of distinct entries, however
often they occur. Sequences are kept by context, and a frequent context is spread over
several partitions by successor. A context's sums (how many successors of each small
count, the lower order's mass of the seen ones) come back where a chunk has an unseen
successor, and give the backoff weight. Each token is then evaluated from the highest
order down.

Words are known by 64-bit hashes, sequences by their words' numbers. Counts of counts
are added up by Spark; the driver gets one row for each.

Good-Turing needs counts of counts that fall evenly. Where a factor is not between 0
and 1, counts of counts are smoothed by a straight line in logarithms; where they allow
none that falls steeply enough, half a count goes. A context whose counts all exceed `k`
gives up nothing; then one is added to its size.

Defined results: null text is empty: one end. Empty training set: every token is
unknown and has probability 1. Repeated rows count and are returned each. A null id
is returned as such; a null in the training column is held out. No rows: no rows.
Other columns are left out."""

from __future__ import annotations

import pickle
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunk_count, discard, release, scratch_path, slices, sweep, task_count, utf8_view
from .sorting import distinct_at, order_of
from .words import find, mixed

K = 5
ORDER = 3
CHUNK_BYTES = 8 << 20
PART_BYTES = 2 << 20
#: Tokens of a context for each partition that holds it.
SPREAD = 1 << 20
_END = np.uint64(0x5E9D3A7C11F20B48)
_ROWS = {"kind": pa.int32(), "key": pa.int64(), "chunk": pa.int64(), "blob": pa.binary()}
_DDL = "kind int, key long, chunk long, blob binary"
_STATE, _ASK, _TELL, _STAT = 0, 1, 2, 3


def _pack(x) -> bytes:
    return zstandard.ZstdCompressor(level=3).compress(pickle.dumps(x))


def _unpack(blob: bytes):
    return pickle.loads(zstandard.ZstdDecompressor().decompress(blob))


def _slim(x: np.ndarray) -> np.ndarray:
    most = int(x.max(initial=0))
    return x.astype(np.uint8 if most < 1 << 8 else np.uint16 if most < 1 << 16 else np.uint32 if most < 1 << 32 else np.int64)


def _squeezed(x: np.ndarray) -> tuple[str, bytes]:
    """Numbers from 0 on, in as few bytes as the largest needs, byte by byte."""
    x = _slim(x)
    return x.dtype.char, x.view(np.uint8).reshape(-1, x.itemsize).T.tobytes()


def _whole(x: tuple[str, bytes]) -> np.ndarray:
    kind = np.dtype(x[0])
    return np.ascontiguousarray(np.frombuffer(x[1], np.uint8).reshape(kind.itemsize, -1).T).view(kind).reshape(-1).astype(np.int64)


def _table(rows: list[tuple], kinds: dict[str, pa.DataType] = _ROWS) -> pa.Table:
    columns = list(zip(*rows, strict=True)) or [()] * len(kinds)
    return pa.table([pa.array(c, k) for c, k in zip(columns, kinds.values(), strict=True)], names=list(kinds))


def _edges(sorted_keys: np.ndarray) -> np.ndarray:
    return np.flatnonzero(np.concatenate(([True], sorted_keys[1:] != sorted_keys[:-1], [True]))) if len(sorted_keys) else np.zeros(1, np.int64)


def _falling(count: np.ndarray) -> np.ndarray:
    """Places in the order of falling counts, of equal ones the first first."""
    return order_of(count.max(initial=0) - count)


class Discounts:
    """Good-Turing factors of the counts 1 to k, from counts of counts n[1] to n[k + 1]."""

    def __init__(self, n: np.ndarray, k: int = K):
        n, r = np.asarray(n, float), np.arange(1, k + 1)
        self.k, self.factor = k, np.ones(k + 2)
        with np.errstate(divide="ignore", invalid="ignore"):
            common = (k + 1) * n[k + 1] / n[1]
            d = ((r + 1) * n[2 : k + 2] / (r * n[1 : k + 1]) - common) / (1 - common)
        if not (np.isfinite(d) & (d > 0) & (d < 1)).all():
            d = self._smoothed(n, r)
        self.factor[1 : k + 1] = d

    @staticmethod
    def _smoothed(n: np.ndarray, r: np.ndarray) -> np.ndarray:
        """Factors from a straight line through log n of log r."""
        some = np.arange(1, len(r) + 2)
        some = some[n[some] > 0]
        slope = np.polyfit(np.log(some), np.log(n[some]), 1)[0] if len(some) > 1 else 0.0
        return ((r + 1) / r) ** (slope + 1) if slope < -1 else (r - 0.5) / r

    def of(self, counts: np.ndarray) -> np.ndarray:
        return self.factor[np.minimum(counts, self.k + 1)]


class Unigrams:
    def __init__(self, n: np.ndarray, tokens: int):
        self.discounts, self.tokens = Discounts(n), tokens
        r = np.arange(1, K + 1)
        lost = float(((1 - self.discounts.factor[1 : K + 1]) * r * np.asarray(n, float)[1 : K + 1]).sum())
        self.total = tokens if lost > 0 else tokens + 1
        self.unknown = (lost if lost > 0 else 1.0) / self.total if tokens else 1.0

    def of(self, counts: np.ndarray) -> np.ndarray:
        """Probabilities of words of these counts; count 0: all unknown words together."""
        return np.where(counts > 0, self.discounts.of(counts) * counts / max(self.total, 1), self.unknown)


def _chunks(batches):
    held, size = [], 0
    for batch in batches:
        for part in slices(batch, 2, PART_BYTES):
            n = len(utf8_view(part.column(2))[0])
            if held and size + n > CHUNK_BYTES:
                yield held
                held, size = [], 0
            held.append(part)
            size += n
    if held:
        yield held
    held = []
    release()


def _store(buckets: int):
    """Chunks as word numbers, and their distinct words with training counts, by bucket."""

    def run(batches):
        for parts in _chunks(batches):
            ids, train, hashes, lengths = [], [], [], []
            for part in parts:
                ids += part.column(0).to_pylist()
                train += part.column(1).to_pylist()
                data, offsets = utf8_view(part.column(2))
                _, _, text, h = find(data, offsets)
                n = np.bincount(text, minlength=part.num_rows)
                hashes.append(np.insert(h, np.cumsum(n), _END))  # an end behind each text's words
                lengths.append(n + 1)
            hashes, lengths, train = np.concatenate(hashes), np.concatenate(lengths), np.array(train, bool)
            words, _, code = distinct_at(hashes)
            bucket = (words % np.uint64(buckets)).astype(np.int64)
            order = order_of(bucket)
            place = np.empty(len(order), np.int64)
            place[order] = np.arange(len(order))
            words, bucket, code = words[order], bucket[order], place[code]
            seen = np.bincount(code[np.repeat(train, lengths)], minlength=len(words))
            often = _falling(np.bincount(code, minlength=len(words)))
            rank = np.empty_like(often)
            rank[often] = np.arange(len(often))
            chunk = int(np.frombuffer(np.random.bytes(8), np.int64)[0])  # stored with what it names
            edge = _edges(bucket)
            state = _pack((ids, _slim(lengths), train, _slim(often), _squeezed(rank[code]), bucket[edge[:-1]], _slim(np.diff(edge))))
            rows = [(_STATE, chunk, chunk, state)]
            rows += [(_ASK, int(bucket[a]), chunk, _pack((words[a:b], _slim(seen[a:b])))) for a, b in zip(edge[:-1], edge[1:], strict=True)]
            rows.append(_stat([int(lengths[train].sum()), int(train.sum())]))
            yield from _table(rows).to_batches()

    return run


def _stat(numbers) -> tuple:
    return _STAT, 0, 0, np.asarray(numbers, "<i8").tobytes()


def _count_words(buckets: int):
    """Each asking chunk's counts and numbers of its words, and counts of counts. Frequent words get small numbers."""

    def run(group: pa.Table) -> pa.Table:
        bucket = group.column("key")[0].as_py()
        asked = [_unpack(b) for b in group.column("blob").to_pylist()]
        words, _, at = distinct_at(np.concatenate([w for w, _ in asked]))
        count = np.bincount(at, np.concatenate([n for _, n in asked]).astype(float), minlength=len(words)).astype(np.int64)
        often = _falling(count)
        number = np.empty_like(often)
        number[often] = np.arange(len(often))
        cut = np.cumsum([len(w) for w, _ in asked])[:-1]
        rows = [(_TELL, bucket, c, _pack((_slim(number[i]), _slim(count[i])))) for c, i in zip(group.column("chunk").to_pylist(), np.split(at, cut), strict=True)]
        rows.append(_stat([*np.bincount(np.minimum(count, K + 2), minlength=K + 3), int((count > 0).sum())]))
        return _table(rows)

    return run


def _bucket_of(numbers: list[np.ndarray], share: np.ndarray, buckets: int) -> np.ndarray:
    """The partition of a context's share, from the words' numbers."""
    x = share.astype(np.uint64)
    for n in numbers:
        x = mixed(x + n.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return (x % np.uint64(buckets)).astype(np.int64)


class Level:
    """A chunk's distinct sequences of one length, in the order of their context and last word.

    context and last: which of the chunk's contexts (0 is that of text starts alone) and words;
    at: each token's sequence; below: the sequence without its first word, one level lower."""

    def __init__(self, chunk: Chunk, lower: Level | None, numbers: list[np.ndarray], context_count: np.ndarray, buckets: int):
        n = len(chunk.number)
        before = np.concatenate(([0], (chunk.code if lower is None else lower.at)[:-1] + 1))
        before[chunk.begin] = 0
        bits = n.bit_length()
        key, first, self.at = distinct_at(before << bits | chunk.code)
        self.last, which = key & ((1 << bits) - 1), key >> bits
        self.below = chunk.code[first] if lower is None else lower.at[first]
        self.seen = np.bincount(self.at[chunk.in_train], minlength=len(key))
        edge = _edges(which)
        some = which[edge[:-1]]  # the contexts that occur
        self.context = np.repeat(np.arange(len(some)), np.diff(edge))
        self.first = edge[:-1]
        self.numbers, self.context_count = [x[some] for x in numbers], context_count[some]
        spread = 1 + self.context_count // SPREAD
        share = chunk.number[self.last] % spread[self.context]
        self.bucket = _bucket_of([x[self.context] for x in self.numbers], share, buckets)
        self.order = order_of(self.bucket)
        # A frequent context asks all its partitions, whether it has sequences there or not.
        self.hot = spread > 1
        hot = np.flatnonzero(self.hot)
        self.mark = np.repeat(hot, spread[hot])
        share = np.arange(len(self.mark)) - np.repeat(np.cumsum(spread[hot]) - spread[hot], spread[hot])
        self.mark_bucket = _bucket_of([x[self.mark] for x in self.numbers], share, buckets)
        self.count = self.probability = None

    def parts(self) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
        """(bucket, sequences, contexts) in the order of buckets."""
        marks: dict[int, np.ndarray] = {b: self.mark[self.mark_bucket == b] for b in np.unique(self.mark_bucket).tolist()}
        edge = _edges(self.bucket[self.order])
        spans = {int(self.bucket[self.order[a]]): self.order[a:b] for a, b in zip(edge[:-1].tolist(), edge[1:].tolist(), strict=True)}
        none = np.zeros(0, np.int64)
        for b in sorted(set(spans) | set(marks)):
            some = spans.get(b, none)
            own = self.context[some]
            contexts = own[_edges(own)[:-1]] if len(own) else none
            yield b, some, np.union1d(contexts, marks[b]) if b in marks else contexts

    def hear(self, told: dict[int, bytes], discounts: Discounts) -> None:
        """Takes in the partitions' answers: counts, sizes of contexts, and backoff weights where they are needed."""
        self.count, found = np.zeros(len(self.last), np.int64), []
        alone = np.zeros(len(self.context_count), bool)  # nothing is given up
        for b, some, contexts in self.parts():
            count, nothing, wanted, small, large, mass = _unpack(told[b])
            self.count[some] = _whole(count)
            alone[contexts] |= np.unpackbits(nothing, count=len(contexts)).astype(bool)
            found.append((contexts[_whole(wanted)], _whole(small).reshape(-1, K), _whole(large), mass))
        contexts, _, at = distinct_at(np.concatenate([c for c, *_ in found]))
        add = lambda x: np.bincount(at, x, minlength=len(contexts))
        small, r, d = np.concatenate([s for _, s, _, _ in found]), np.arange(1, K + 1), discounts.factor[1 : K + 1]
        kept = add(small @ (r * d) + np.concatenate([x for *_, x, _ in found]))
        alone[contexts] = add(small.sum(axis=1)) == 0
        self.size = np.maximum(self.context_count + alone, 1).astype(float)
        mass = add(np.concatenate([m for *_, m in found]))
        self.backoff = np.ones(len(self.context_count))  # of a context that was not seen
        self.backoff[contexts] = (self.size[contexts] - kept) / self.size[contexts] / (1 - mass)
        self.discounts = discounts

    def evaluate(self, lower: np.ndarray) -> np.ndarray:
        """Each sequence's probability of its last word, from the probabilities one level lower."""
        seen = self.discounts.of(self.count) * self.count / self.size[self.context]
        return np.where(self.count > 0, seen, self.backoff[self.context] * lower[self.below])


class Chunk:
    """A stored chunk with what it has been told so far: {order: {bucket: answer}}, and its sequences of up to order words."""

    def __init__(self, state: bytes, told: dict[int, dict[int, bytes]], order: int, buckets: int, train_texts: int, discounts: list[Discounts]):
        self.ids, lengths, self.train, often, code, parts, sizes = _unpack(state)
        self.lengths = lengths.astype(np.int64)
        number, count = [], []
        for b in parts.tolist():
            n, c = _unpack(told[1][b])
            number.append(n.astype(np.int64) * buckets + b + 1)  # 0 is the start
            count.append(c.astype(np.int64))
        number, count = np.concatenate(number), np.concatenate(count)
        by_number = order_of(number)
        place = np.empty_like(by_number)
        place[by_number] = np.arange(len(by_number))
        self.number, self.count = number[by_number], count[by_number]
        self.code = place[often.astype(np.int64)[_whole(code)]]
        self.begin = np.cumsum(self.lengths) - self.lengths
        self.in_train = np.repeat(self.train, self.lengths)
        self.levels: list[Level] = []
        numbers, counts = [np.append(0, self.number)], np.append(train_texts, self.count)
        for k in range(2, order + 1):
            lower = self.levels[-1] if self.levels else None
            level = Level(self, lower, numbers, counts, buckets)
            self.levels.append(level)
            if k in told:
                level.hear(told[k], discounts[k - 2])
                numbers = [np.append(0, x[level.context]) for x in level.numbers] + [np.append(0, self.number[level.last])]
                counts = np.append(train_texts, level.count)


def _told(answers: pa.Table) -> dict[int, dict[int, bytes]]:
    out: dict[int, dict[int, bytes]] = {}
    for k, b, blob in zip(answers.column("kind").to_pylist(), answers.column("key").to_pylist(), answers.column("blob").to_pylist(), strict=True):
        out.setdefault(k, {})[b] = blob
    return out


def _ask(buckets: int, train_texts: int, discounts: list[Discounts]):
    """A chunk's distinct sequences of the next order, by partition of their context."""

    def run(states: pa.Table, answers: pa.Table) -> pa.Table:
        rows = []
        for name, state in zip(states.column("chunk").to_pylist(), states.column("blob").to_pylist(), strict=True):
            told = _told(answers)
            chunk = Chunk(state, told, len(told) + 1, buckets, train_texts, discounts)
            level = chunk.levels[-1]
            if len(chunk.levels) > 1:
                below = chunk.levels[-2]
                lower, size = below.count[level.below], below.size[below.context[level.below]]
            else:
                lower, size = chunk.count[level.below], None
            for b, some, contexts in level.parts():
                own = np.searchsorted(contexts, level.context[some])
                numbers = [_squeezed(np.diff(level.numbers[0][contexts], prepend=0)), *(_squeezed(x[contexts]) for x in level.numbers[1:])]
                seen = level.seen[some]
                # The lower order's count and size matter only of what was seen in training.
                asked = (numbers, _squeezed(np.bincount(own, minlength=len(contexts))), np.packbits(level.hot[contexts]), _squeezed(chunk.number[level.last[some]]), _squeezed(seen), _squeezed(lower[some][seen > 0]))
                rows.append((_ASK, b, name, _pack((*asked, None if size is None else _squeezed(_by_context(size[some], own, len(contexts)).astype(np.int64))))))
        release()
        return _table(rows)

    return run


def _by_context(values: np.ndarray, own: np.ndarray, n: int) -> np.ndarray:
    """The value that all of a context's sequences have; 0 without a sequence."""
    out = np.zeros(n)
    out[own] = values
    return out


def _count(lower_words: Unigrams | None, lower: Discounts | None):
    """Each asking chunk's counts, and for the contexts that want them what their backoff weights need."""

    def run(group: pa.Table) -> pa.Table:
        asked = [_unpack(b) for b in group.column("blob").to_pylist()]
        columns = []
        for c in range(len(asked[0][0])):
            each = [_whole(numbers[c]) for numbers, *_ in asked]
            columns.append(np.concatenate([np.cumsum(x) for x in each] if c == 0 else each))
        name = columns[0]
        for column in columns[1:]:  # one number for several, exactly
            name = distinct_at(name)[2]
            values, _, inner = distinct_at(column)
            name = name * max(len(values), 1) + inner
        name, _, of_context = distinct_at(name)
        n_contexts = [len(_whole(x[0][0])) for x in asked]
        successors = np.concatenate([_whole(x[1]) for x in asked])
        owner = np.repeat(of_context, successors)
        last, _, inner = distinct_at(np.concatenate([_whole(x[3]) for x in asked]))
        _, one, at = distinct_at(owner * max(len(last), 1) + inner)
        seen = np.concatenate([_whole(x[4]) for x in asked])
        count = np.bincount(at, seen.astype(float), minlength=len(one)).astype(np.int64)
        below = np.zeros(len(one), np.int64)
        below[at[seen > 0]] = np.concatenate([_whole(x[5]) for x in asked])
        context = owner[one]
        if lower_words is not None:
            p = lower_words.of(below)
        else:
            size = np.zeros(len(name))
            np.maximum.at(size, of_context, np.concatenate([_whole(x[6]) for x in asked]).astype(float))
            p = lower.of(below) * below / np.maximum(size[context], 1)
        small = np.bincount(context * (K + 2) + np.minimum(count, K + 1), minlength=len(name) * (K + 2)).reshape(-1, K + 2)[:, 1 : K + 1]
        large = np.bincount(context, np.where(count > K, count, 0), minlength=len(name)).astype(np.int64)
        mass = np.bincount(context, np.where(count > 0, p, 0), minlength=len(name))
        nothing, known = small.sum(axis=1) == 0, np.bincount(context, count, minlength=len(name)) > 0
        rows, key = [], group.column("key")[0].as_py()
        a = i = 0
        for chunk, message, n in zip(group.column("chunk").to_pylist(), asked, n_contexts, strict=True):
            mine = of_context[a : a + n]
            length = successors[a : a + n]
            m = int(length.sum())
            got = count[at[i : i + m]]
            unseen = np.bincount(np.repeat(np.arange(n), length), got == 0, minlength=n) > 0
            want = np.flatnonzero((unseen | np.unpackbits(message[2], count=n).astype(bool)) & known[mine])
            about = mine[want]
            rows.append((_TELL, key, chunk, _pack((_squeezed(got), np.packbits(nothing[mine] & known[mine]), _squeezed(want), _squeezed(small[about].reshape(-1)), _squeezed(large[about]), mass[about]))))
            a, i = a + n, i + m
        rows.append(_stat(np.bincount(np.minimum(count, K + 2), minlength=K + 3)))
        return _table(rows)

    return run


_SCORES = {"doc_id": pa.int64(), "held_out": pa.bool_(), "n_tokens": pa.int64(), "n_known": pa.int64(), "train_tokens": pa.int64(), "base_score": pa.float64(), "score": pa.float64()}


def _evaluate(buckets: int, train_texts: int, types: int, words: Unigrams, discounts: list[Discounts]):
    def run(states: pa.Table, answers: pa.Table) -> pa.Table:
        rows = []
        for state in states.column("blob").to_pylist():
            told = _told(answers)
            chunk = Chunk(state, told, len(told), buckets, train_texts, discounts)
            p, at = words.of(chunk.count), chunk.code
            for level in chunk.levels:
                p, at = level.evaluate(p), level.at
            n = chunk.count[chunk.code]
            base = np.log10((n + 0.1) / (words.tokens + 0.1 * (types + 1)))
            add = lambda x: np.add.reduceat(x, chunk.begin)  # noqa: B023, E731
            rows += zip(chunk.ids, (~chunk.train).tolist(), chunk.lengths.tolist(), add((n > 0).astype(np.int64)).tolist(), [words.tokens] * len(chunk.ids), add(base).tolist(), add(np.log10(p)[at]).tolist(), strict=True)
        release()
        return _table(rows, _SCORES)

    return run


def _added(batches):
    """One row for a task: the sum of its rows of numbers."""
    total = None
    for batch in batches:
        for blob in batch.column(0).to_pylist():
            x = np.frombuffer(blob, "<i8")
            total = x if total is None else total + x
    if total is not None:
        yield pa.RecordBatch.from_arrays([pa.array([total.tolist()], pa.list_(pa.int64()))], ["n"])


def scores(docs: DataFrame, train: str = "train", id_col: str = "doc_id", text_col: str = "text", order: int = ORDER) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score and score (log10) of every row.

    Rows where the column train is true are learned from; all are scored. order is the number of
    words in the longest sequence that is counted, 1 at least."""
    if order < 1:
        raise ValueError("order must be 1 or more")
    spark = docs.sparkSession
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(train), F.lit(False)).alias("train"), F.col(text_col).alias("text"))
    buckets, tasks = chunk_count(docs, 1 << 20, 16), task_count(docs)

    def kept(df: DataFrame) -> tuple[DataFrame, str]:
        path = scratch_path(spark)
        df.write.partitionBy("kind").option("compression", "none").parquet(path)
        return spark.read.schema("key long, chunk long, blob binary, kind int").parquet(path), path

    def stats(df: DataFrame, size: int) -> list[int]:
        parts = df.filter(F.col("kind") == _STAT).select("blob").mapInArrow(_added, "n array<long>")
        sums = parts.select(F.posexplode("n").alias("i", "n")).groupBy("i").agg(F.sum("n").alias("n")).collect()  # a row for each of size numbers
        return [next((r.n for r in sums if r.i == i), 0) for i in range(size)]

    of_kind = lambda df, k: df.filter(F.col("kind") == k)
    by = lambda df, column: df.repartition(tasks, column).groupBy(column)
    stored, path = kept(rows.mapInArrow(_store(buckets), _DDL))
    tokens, texts = stats(stored, 2)
    found, _ = kept(by(of_kind(stored, _ASK), "key").applyInArrow(_count_words(buckets), _DDL))
    discard(spark, f"{path}/kind={_ASK}")
    sweep(spark)
    *n, types = stats(found, K + 4)
    words, discounts = Unigrams(np.array(n), tokens), []
    states = of_kind(stored, _STATE)
    told = of_kind(found, _TELL).select("chunk", "key", "blob", F.lit(1).alias("kind"))
    for k in range(2, order + 1):
        # No name for what asks: its shuffles can go as soon as the answers are written.
        found, _ = kept(by(by(states, "chunk").cogroup(by(told, "chunk")).applyInArrow(_ask(buckets, texts, discounts), _DDL), "key").applyInArrow(_count(words if k == 2 else None, discounts[-1] if discounts else None), _DDL))
        sweep(spark)
        discounts = [*discounts, Discounts(np.array(stats(found, K + 3)))]
        told = told.union(of_kind(found, _TELL).select("chunk", "key", "blob", F.lit(k)))
    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double"
    return by(states, "chunk").cogroup(by(told, "chunk")).applyInArrow(_evaluate(buckets, texts, types, words, discounts), schema)
