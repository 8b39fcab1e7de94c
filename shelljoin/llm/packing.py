"""Best-fit packing of token sequences by exact complements.

Texts become token counts; only longer ones than a sequence are cut. All packing
decisions need no more than how many pieces there are of each length, at most
`capacity` numbers. On these, lengths are taken from the longest down: the gap that
a piece leaves is looked up among single lengths, then sums of two, then of three
(sets of lengths are bit strings, so a pair look-up is one shift and one `and`), and
the combination is used as often as the counts allow. What fits no gap exactly goes
best fit, longest first. The plan is a list of runs of equal pieces, which is
broadcast; a piece finds its sequence from its rank among those of its length.

Ranks need no shuffle to one task: a piece knows its number within its task and
length, and the counts of the tasks before it, summed by length, are joined.

Defined results: null and empty texts are one end token. Equal documents get
sequences each. No documents: no rows. Extra columns are left out."""

from __future__ import annotations

import os
import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, release, slices, texts
from .wordbpe import MatrixBpe

CAPACITY = 4096
END_ID = 1
#: Distinct words whose ids a worker remembers; beyond, it starts anew.
REMEMBERED = 250_000
PART_BYTES = 2 << 20


class WordIds(dict):
    """Numbers of distinct words; ids of numbered words, encoded in batches as they come up.

    A blank or line feed ends every token of this vocabulary, so a text's ids are those of
    the stretches between them, in order. The string of a special token is such a stretch
    wherever it stands."""

    def __init__(self, vocabulary: bytes):
        super().__init__()
        self.bpe, self.fresh, self.ids = MatrixBpe(vocabulary), [], []

    def __missing__(self, word: str) -> int:
        self[word] = n = len(self)
        self.fresh.append(word)
        return n

    def clear(self) -> None:
        super().clear()
        self.ids = []
        self.bpe.known.clear()

    def encode(self, texts: list[str]) -> list[bytes]:
        """Little-endian 32-bit ids of each text."""
        if len(self) > REMEMBERED:
            self.clear()
        special, alone = self.bpe.special, self.bpe.find_special
        texts = [alone.sub(r" \g<0> ", t) if any(s in t for s in special) else t for t in texts]
        at = [list(map(self.__getitem__, t.replace("\n", " ").split(" "))) for t in texts]
        self.ids += self.bpe.encode(self.fresh, REMEMBERED)
        self.fresh = []
        return [b"".join(map(self.ids.__getitem__, x)) for x in at]


def pieces(docs: DataFrame, vocabulary: bytes, capacity: int = CAPACITY, end_id: int = END_ID, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, and each piece's task and number among that task's of its length."""
    held = docs.sparkSession.sparkContext.broadcast(vocabulary)

    def cut(batches):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        words, seen, task = WordIds(held.value), np.zeros(capacity + 1, np.int64), TaskContext.get().partitionId()
        end = np.array([end_id], "<u4").tobytes()
        for batch in (part for whole in batches for part in slices(whole, 1, PART_BYTES)):
            out = []
            for doc, ids in zip(batch.column(0).to_pylist(), words.encode(texts(batch.column(1))), strict=True):
                ids += end
                for n, a in enumerate(range(0, len(ids), 4 * capacity)):
                    part = ids[a : a + 4 * capacity]
                    length = len(part) // 4
                    out.append((doc, n, a // 4, length, zlib.crc32(part), task, int(seen[length])))
                    seen[length] += 1
            columns = list(zip(*out, strict=True)) or [()] * 7
            kinds = (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["doc_id", "piece", "start", "length", "ids_crc32", "task", "nth"])
        words.clear()
        release()

    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(cut, "doc_id long, piece int, start long, length long, ids_crc32 long, task int, nth long")


class Plan:
    """Runs (length, first rank, pieces, first sequence, pieces to a sequence, offset in it)."""

    def __init__(self, counts: np.ndarray, capacity: int = CAPACITY):
        self.capacity, self.left, self.taken = capacity, [int(x) for x in counts], [0] * (capacity + 1)
        self.runs: list[tuple[int, int, int, int, int, int]] = []
        self.sequences = 0
        #: Bit x of have: some piece of length x is left; have_back holds it at capacity - x.
        self.have = sum(1 << x for x in range(1, capacity + 1) if self.left[x])
        self.have_back = sum(1 << (capacity - x) for x in range(1, capacity + 1) if self.left[x])
        residual = self._exact()
        self._best_fit(residual)

    def _take(self, length: int, n: int) -> int:
        first = self.taken[length]
        self.taken[length] += n
        self.left[length] -= n
        if not self.left[length]:
            self.have &= ~(1 << length)
            self.have_back &= ~(1 << (self.capacity - length))
        return first

    def _pair(self, total: int, spent: tuple[int, ...]) -> tuple[int, int] | None:
        """The two lengths left that add to total, the longest such, given what else the sequence takes."""
        both = self.have & (self.have_back >> (self.capacity - total)) if total > 1 else 0
        both &= ((1 << total) - 1) & ~1
        while both:
            a = both.bit_length() - 1
            b = total - a
            if b > a:
                return None
            if self._enough((*spent, a, b)):
                return a, b
            both &= ~(1 << a)
        return None

    def _enough(self, lengths: tuple[int, ...]) -> bool:
        return all(self.left[x] >= lengths.count(x) for x in set(lengths))

    def _complement(self, length: int) -> tuple[int, ...] | None:
        gap = self.capacity - length
        if not gap:
            return ()
        if self._enough((length, gap)):
            return (gap,)
        if pair := self._pair(gap, (length,)):
            return pair
        some = self.have & ((1 << max(gap - 1, 0)) - 1)
        while some:
            a = some.bit_length() - 1
            if 3 * a < gap:  # the longest of three is a third at least
                return None
            if self._enough((length, a)) and (pair := self._pair(gap - a, (length, a))):
                return (a, *pair)
            some &= ~(1 << a)
        return None

    def _exact(self) -> list[tuple[int, int]]:
        residual = []
        for length in range(self.capacity, 0, -1):
            while self.left[length]:
                found = self._complement(length)
                if found is None:
                    residual.append((length, self.left[length]))
                    self.have &= ~(1 << length)
                    self.have_back &= ~(1 << (self.capacity - length))
                    self.left[length] = 0
                    continue
                used = (length, *found)
                n, offset = min(self.left[x] // used.count(x) for x in set(used)), 0
                for x in used:
                    self.runs.append((x, self._take(x, n), n, self.sequences, 1, offset))
                    offset += x
                self.sequences += n
        return residual

    def _best_fit(self, residual: list[tuple[int, int]]) -> None:
        open_: dict[int, list[tuple[int, int]]] = {}  # by gap: (first sequence, sequences)
        gaps = 0

        def put(gap: int, first: int, n: int) -> None:
            nonlocal gaps
            if gap and n:
                open_.setdefault(gap, []).append((first, n))
                gaps |= 1 << gap

        for length, n in residual:
            while n:
                if fits := gaps >> length:
                    gap = length + (fits & -fits).bit_length() - 1
                    first, bins = open_[gap].pop()
                    if not open_[gap]:
                        gaps &= ~(1 << gap)
                else:
                    gap, first, bins = self.capacity, self.sequences, -(-n // (self.capacity // length))
                    self.sequences += bins
                each = gap // length
                full, over = divmod(min(n, bins * each), each)
                for at, count, to_each in ((first, full, each), (first + full, 1, over)):
                    if count and to_each:
                        self.runs.append((length, self.taken[length], count * to_each, at, to_each, self.capacity - gap))
                        self.taken[length] += count * to_each
                        n -= count * to_each
                        put(gap - to_each * length, at, count)
                put(gap, first + full + (over > 0), bins - full - (over > 0))


def lower_bound(counts: np.ndarray, capacity: int = CAPACITY) -> int:
    """No packing has fewer sequences."""
    return -(-int((np.arange(len(counts)) * counts).sum()) // capacity)


def assign(cut: DataFrame, capacity: int = CAPACITY) -> DataFrame:
    """The pieces with sequence_id and offset. cut must be stored: it is read twice."""
    spark = cut.sparkSession
    by_task = cut.groupBy("length", "task").agg(F.count("*").alias("n"))
    before = Window.partitionBy("length").orderBy("task").rowsBetween(Window.unboundedPreceding, -1)
    starts = by_task.select("length", "task", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("before"))
    counts = np.zeros(capacity + 1, np.int64)
    for row in cut.groupBy("length").agg(F.count("*").alias("n")).collect():  # at most capacity rows
        counts[row.length] = row.n
    runs = np.array(sorted(Plan(counts, capacity).runs), np.int64).reshape(-1, 6)
    held = spark.sparkContext.broadcast(runs)

    def look_up(batches):
        runs = held.value
        begin = np.searchsorted(runs[:, 0], np.arange(capacity + 2))
        for batch in batches:
            length, rank = (batch.column(batch.schema.get_field_index(x)).to_numpy() for x in ("length", "rank"))
            run = np.zeros(len(length), np.int64)
            for x in np.unique(length):
                a, b = begin[x], begin[x + 1]
                run[length == x] = a + np.searchsorted(runs[a:b, 1], rank[length == x], side="right") - 1
            _, first, _, sequence, each, offset = runs[run].T
            nth = rank - first
            got = [pa.array(sequence + nth // each), pa.array(offset + nth % each * length)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:5], *got], [*batch.schema.names[:5], "sequence_id", "offset"])

    ranked = cut.join(starts, ["length", "task"]).select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("before") + F.col("nth")).alias("rank"))
    return ranked.mapInArrow(look_up, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")


def pack(docs: DataFrame, vocabulary: bytes, capacity: int = CAPACITY, end_id: int = END_ID, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece.

    The pieces (no texts, some tens of bytes each) are stored in between, so texts are read once."""
    return assign(materialize(pieces(docs, vocabulary, capacity, end_id, id_col, text_col)), capacity)
