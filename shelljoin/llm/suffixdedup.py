"""Removal of byte strings that an earlier document has, by column-wise suffix sorting.

The collection's suffixes are sorted the way the Burrows-Wheeler transform of many
documents is built column by column: each round puts one more symbol of every
string in front of its suffix, finds the new suffixes' places from the ranks of
their symbols in the transform so far, and inserts them in one sequential pass;
common prefixes of new neighbours are kept up as they come, as far as the asked
length. Rounds cost a pass each, so strings must be short and few. Two things see
to that, and lose nothing:

1. Every window of `length` bytes has a key: the least hash among its grams of
   `GRAM` bytes. Equal windows have equal keys. Keys that only one document has
   can't matter; each chunk sends its distinct keys (4 bytes each), and gets back a
   bit for each.
2. Runs of windows with one shared key become strings, each distinct one of a chunk
   once, and meet by key. The sorter works on some keys of a bucket at a time, in memory
   while they fit there, and otherwise on files that each round reads and writes from
   front to back. A key that very many chunks have comes with ever other
   surroundings; its windows go by themselves, by hash, so that no bucket grows
   with one key.

Every window learns the smallest document that has it and the chunks remove what
an earlier document has. Chunks are made by a hash of the id, so any rerun makes the
same; texts are shuffled once.

Defined results: null text is empty; matches never cross documents; documents of
one id don't cut each other; a null id neither cuts nor is cut. Repeated rows are
returned each."""

from __future__ import annotations

import hashlib
import pickle
import tempfile
import zlib
from functools import cache

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunk_count, fresh, task_count, utf8_view
from .sorting import distinct, distinct_at
from .words import mixed

LENGTH = 50
GRAM = 20
#: Windows in one string, so that no string has more rounds than LENGTH + RUN.
RUN = 64
#: Chunks from which a key's windows go by themselves; strings of fewer chunks fit in a task.
HOT_CHUNKS = 2048
#: Strings that are sorted at a time (more where one key has more), so that a round's arrays stay in the cache.
BATCH = 2048
#: Bytes of sorted suffixes from which they stand in files, and suffixes of a file that are in memory at a time.
SORT_BYTES = 64 << 20
SEGMENT = 1 << 20
#: Windows whose keys are found at a time.
BLOCK = 1 << 15
CHUNK_BYTES = 2 << 20
_BASE = 0xD1342543DE82EF95
_INVERSE = pow(_BASE, -1, 1 << 64)


@cache
def _scales(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse."""
    up, down = np.full(n, _BASE, np.uint64), np.full(n, _INVERSE, np.uint64)
    up[:1] = down[:1] = 1
    return np.multiply.accumulate(up), np.multiply.accumulate(down)


def gram_hashes(data: np.ndarray, gram: int) -> np.ndarray:
    n = len(data)
    up, down = (x[:n] for x in _scales(max(n, BLOCK + 256)))
    total = np.zeros(n + 1, np.uint64)
    np.cumsum((data.astype(np.uint64) + np.uint64(0x51)) * up, out=total[1:])
    return mixed((total[gram:] - total[: n - gram + 1]) * down[: n - gram + 1])


def window_keys(data: np.ndarray, length: int, gram: int) -> np.ndarray:
    """The least gram hash in each window of length bytes, a block of windows at a time."""
    out = np.empty(max(0, len(data) - length + 1), np.uint64)
    for a in range(0, len(out), BLOCK):
        least, have, want = gram_hashes(data[a : a + BLOCK + length - 1], gram), 1, length - gram + 1
        while have * 2 <= want:
            least = np.minimum(least[:-have], least[have:])
            have *= 2
        rest = want - have
        out[a : a + BLOCK] = np.minimum(least[: len(least) - rest], least[rest:])
    return out


class Runs:
    """Maximal runs of windows with one key in the texts data[offsets[i]:offsets[i + 1]]."""

    def __init__(self, data: np.ndarray, offsets: np.ndarray, length: int):
        size = np.diff(offsets)
        none = np.zeros(0, np.int64)
        self.begin, self.end, self.text, self.key = none, none, none, np.zeros(0, np.uint64)
        if len(data) >= length and (size >= length).any():
            keys = window_keys(data, length, min(GRAM, length))
            long = size >= length
            change = np.flatnonzero(keys[1:] != keys[:-1]) + 1
            edge = distinct(np.concatenate((change, offsets[:-1][long], offsets[1:][long] - length + 1)))
            text = np.searchsorted(offsets, edge[:-1], side="right") - 1
            inside = edge[:-1] + length <= offsets[text + 1]
            self.begin, self.end, self.text = edge[:-1][inside], edge[1:][inside], text[inside]
            self.key = keys[self.begin]

    def distinct(self, buckets: int) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(bucket, 31 bits of the key, whether several texts have it) of the distinct keys, by bucket and bits; and each run's place there."""
        bucket, bits = (self.key % np.uint64(buckets)).astype(np.int64), (self.key >> np.uint64(33)).astype(np.int64)
        both, _, at = distinct_at(bucket << 31 | bits)
        low, high = np.full(len(both), 1 << 60), np.full(len(both), -1)
        np.minimum.at(low, at, self.text)
        np.maximum.at(high, at, self.text)
        return both >> 31, both & 0x7FFFFFFF, low != high, at


def _frame(batch) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(ids, data, offsets) of (chunk, doc_id, text) rows."""
    column = batch.column("text")
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    data, offsets = utf8_view(column)
    return batch.column("doc_id").to_numpy(), data, offsets


def _ask(buckets: int, length: int):
    def run(group: pa.Table) -> pa.Table:
        _, data, offsets = _frame(group)
        bucket, bits, several, _ = Runs(data, offsets, length).distinct(buckets)
        edge = np.flatnonzero(np.concatenate((np.diff(bucket, prepend=-1) != 0, [True]))) if len(bucket) else np.zeros(1, int)
        word = (bits | several.astype(np.int64) << 31).astype("<u4")
        chunk = group.column("chunk")[0].as_py()
        rows = [(chunk, int(bucket[a]), word[a:b].tobytes()) for a, b in zip(edge[:-1], edge[1:], strict=True)]
        return _table(rows, {"chunk": pa.int64(), "bucket": pa.int64(), "blob": pa.binary()})

    return run


def _table(rows: list[tuple], kinds: dict[str, pa.DataType]) -> pa.Table:
    columns = list(zip(*rows, strict=True)) or [()] * len(kinds)
    return pa.table([pa.array(c, k) for c, k in zip(columns, kinds.values(), strict=True)], names=list(kinds))


def _answer(group: pa.Table) -> pa.Table:
    """For each chunk's keys of a bucket: which another document has, which many chunks have."""
    words = [np.frombuffer(x.as_py(), "<u4") for x in group.column("blob")]
    sizes = [len(w) for w in words]
    flat = np.concatenate(words)
    _, at, chunks = np.unique(flat & 0x7FFFFFFF, return_inverse=True, return_counts=True)
    several = np.bincount(at, flat >> 31) > 0
    shared, hot = (several | (chunks > 1))[at], (chunks >= HOT_CHUNKS)[at]
    cut, bucket = np.cumsum(sizes)[:-1], group.column("bucket")[0].as_py()
    rows = [
        (c, bucket, np.packbits(s).tobytes() + np.packbits(h).tobytes())
        for c, s, h in zip(group.column("chunk").to_pylist(), np.split(shared, cut), np.split(hot, cut), strict=True)
        if s.any()
    ]
    return _table(rows, {"chunk": pa.int64(), "bucket": pa.int64(), "blob": pa.binary()})


_ROWS = {"chunk": pa.int64(), "bucket": pa.int64(), "blob": pa.binary()}
_DDL = "chunk long, bucket long, blob binary"


class Strings:
    """A chunk's runs of windows with shared keys: which strings, and where."""

    def __init__(self, docs: pa.Table, answers: dict[int, bytes], buckets: int, length: int):
        # Rows come in any order; both visits must number strings alike.
        self.ids, self.data, self.offsets = _frame(docs.sort_by([("doc_id", "ascending"), ("text", "ascending")]))
        runs = Runs(self.data, self.offsets, length)
        bucket, bits, _, at = runs.distinct(buckets)
        shared, hot = np.zeros(len(bucket), bool), np.zeros(len(bucket), bool)
        for b, blob in answers.items():
            i, j = np.searchsorted(bucket, [b, b + 1])
            half = len(blob) // 2
            shared[i:j] = np.unpackbits(np.frombuffer(blob[:half], np.uint8), count=j - i)
            hot[i:j] = np.unpackbits(np.frombuffer(blob[half:], np.uint8), count=j - i)
        raw = self.data.tobytes()
        keep = np.flatnonzero(shared[at])
        step = np.where(hot[at[keep]], 1, RUN)
        n = -(-(runs.end[keep] - runs.begin[keep]) // step)
        run = np.repeat(np.arange(len(keep)), n)
        self.place = runs.begin[keep][run] + step[run] * (np.arange(len(run)) - np.repeat(np.cumsum(n) - n, n))
        stop = np.minimum(self.place + step[run], runs.end[keep][run]) + length - 1
        number: dict[bytes, int] = {}
        self.string = np.array([number.setdefault(raw[a:b], len(number)) for a, b in zip(self.place.tolist(), stop.tolist(), strict=True)], np.int64)
        self.strings = list(number)
        first = np.flatnonzero(np.diff(np.maximum.accumulate(self.string), prepend=-1))  # where each string stands for the first time
        kept = at[keep][run[first]]
        self.where, self.key = bucket[kept], bits[kept].astype(np.uint32)
        for s in np.flatnonzero(step[run[first]] == 1).tolist():
            k = zlib.crc32(self.strings[s])
            self.where[s], self.key[s] = k % buckets, k | 1 << 31
        self.text = np.searchsorted(self.offsets, self.place, side="right") - 1
        self.least = np.full(len(self.strings), np.iinfo(np.int64).max)
        np.minimum.at(self.least, self.string, self.ids[self.text])


def _pack(x) -> bytes:
    return zstandard.ZstdCompressor(level=3).compress(pickle.dumps(x))


def _unpack(blob: bytes):
    return pickle.loads(zstandard.ZstdDecompressor().decompress(blob))


def _cut(buckets: int, length: int):
    """The strings of a chunk, by bucket, with the smallest document of each."""

    def run(docs: pa.Table, answers: pa.Table) -> pa.Table:
        if not docs.num_rows:
            return _table([], _ROWS)
        chunk = docs.column("chunk")[0].as_py()
        have = Strings(docs, dict(zip(answers.column("bucket").to_pylist(), answers.column("blob").to_pylist(), strict=True)), buckets, length)
        order = np.argsort(have.where, kind="stable")
        edge = np.flatnonzero(np.concatenate((np.diff(have.where[order], prepend=-1) != 0, [True]))) if len(order) else np.zeros(1, int)
        rows = []
        for i, j in zip(edge[:-1], edge[1:], strict=True):
            some = order[i:j]
            rows.append((chunk, int(have.where[some[0]]), _pack((some.astype(np.int32), have.least[some], have.key[some], [have.strings[s] for s in some.tolist()]))))
        return _table(rows, _ROWS)

    return run


class _Column:
    """The suffixes in order, each a word and its common prefix with the one before, as a sequence of segments.

    Beyond SORT_BYTES they stand in files that are read and written from front to back."""

    def __init__(self, words: np.ndarray, common: np.ndarray):
        self.size, self.kinds, self.held, self.files = 0, (words.dtype, common.dtype), [], None
        self.add(words, common)

    def add(self, words: np.ndarray, common: np.ndarray) -> None:
        self.size += len(words)
        self.held.append((words, common))
        if self.files is None and self.size * sum(k.itemsize for k in self.kinds) > SORT_BYTES:
            self.files = tempfile.TemporaryFile(), tempfile.TemporaryFile()
        if self.files is not None:
            for part in self.held:
                for file, x in zip(self.files, part, strict=True):
                    x.tofile(file)
            self.held = []

    def segments(self):
        if self.files is None:
            yield from self.held
            return
        for file in self.files:
            file.seek(0)
        for a in range(0, self.size, SEGMENT):
            yield tuple(np.fromfile(file, kind, min(SEGMENT, self.size - a)) for file, kind in zip(self.files, self.kinds, strict=True))

    def close(self) -> None:
        for file in self.files or ():
            file.close()


class _Occurrences:
    """What is known of each symbol while the transform is read from front to back: where its suffixes go, what the next has in common."""

    def __init__(self, totals: np.ndarray, n: int):
        before = np.concatenate(([0], np.cumsum(totals[1:])[:-1]))
        self.next = np.concatenate(([0], n + before))  # the place of a symbol's next suffix
        self.met, self.fresh, self.least = np.zeros(256, bool), np.zeros(256, bool), np.zeros(256, np.int64)

    def read(self, words: np.ndarray, common: np.ndarray, fresh: np.ndarray, last: bool):
        """(place, common prefix, word's index or -1) of every suffix that is new or follows a new one."""
        symbol = np.ascontiguousarray(words.view(np.uint8)[words.itemsize - 1 :: words.itemsize])
        often = np.bincount(symbol, minlength=256)
        order = np.argsort(symbol, kind="stable")[int(often[0]) :]
        group = np.flatnonzero(often[1:]) + 1
        size = often[group]
        edge = np.cumsum(size) - size
        new = fresh[order]
        begins = np.zeros(len(order) + 1, bool)
        begins[edge] = True
        touched = np.append(new, False)
        touched[1:] |= new & ~begins[1:]
        touched[edge[self.fresh[group]]] = True
        at = np.flatnonzero(touched[:-1])
        mine = np.searchsorted(edge, at, side="right") - 1
        place, mine = self.next[group[mine]] + at - edge[mine], group[mine]
        # The least common prefix since the symbol occurred last, and the symbol itself.
        least, first = np.zeros(len(at), np.int64), begins[at]
        inner = at[~first]
        least[~first] = _least_between(np.append(common, common.dtype.type(0)), order[inner - 1] + 1, order[inner] + 1) + 1
        outer = at[first]
        if len(outer) and self.met.any():
            so_far = np.minimum.accumulate(common)[order[outer]]
            least[first] = np.where(self.met[mine[first]], np.minimum(self.least[mine[first]], so_far) + 1, 0)
        if not last:
            behind = np.minimum.accumulate(common[::-1])[::-1]
            self.least = np.minimum(self.least, int(behind[0])) if len(behind) else self.least
            end = order[edge + size - 1]
            beyond = np.append(behind, np.iinfo(common.dtype).max)
            self.least[group] = beyond[end + 1]
            self.met[group], self.fresh[group] = True, new[edge + size - 1]
            self.next[group] += size
        return place, least, np.where(new[at], order[at], -1)


def _least_between(common: np.ndarray, begin: np.ndarray, end: np.ndarray) -> np.ndarray:
    """The least of common[begin:end] for each pair; never empty, and common has one more at its end."""
    down = np.argsort(-begin)  # so that what lies between two pairs costs nothing
    pairs = np.empty(2 * len(begin), np.int64)
    pairs[::2], pairs[1::2] = begin[down], end[down]
    out = np.empty(len(begin), np.int64)
    if len(begin):
        out[down] = np.minimum.reduceat(common, pairs)[::2]
    return out


def _in_memory(data: np.ndarray, size: np.ndarray, length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """column_sort's result with all suffixes in memory.

    Suffixes that a symbol precedes are kept by that symbol and their place. One more symbol before
    each of them gives all suffixes but the empty ones, in order; so where the new ones enter this list
    is where they enter the collection, and what is there only moves on. From the last list, a walk from
    the empty suffixes on finds every suffix."""
    n, end = len(size), np.cumsum(size)
    bits = int(n + size.sum()).bit_length()
    kind = np.int32 if bits <= 22 else np.int64
    places = kind((1 << bits) - 1)
    place = np.arange(n, dtype=kind)
    common = np.zeros(n + 1, np.uint8 if size.max(initial=0) < 256 else np.uint32)  # and one for the end
    before = np.zeros(0, kind)
    for r in range(int(size.max(initial=0))):
        active = np.flatnonzero(size > r)
        fresh = data[end[active] - 1 - r].astype(kind) << kind(bits) | place[active]
        order = np.argsort(fresh)
        active, fresh = active[order], fresh[order]
        ahead = np.searchsorted(before, fresh)
        at = ahead + np.arange(len(fresh))
        old = np.ones(len(before) + len(fresh), bool)
        old[at] = False
        before, moved = np.empty(len(old), kind), before
        before[old], before[at] = moved, fresh
        wider = np.zeros(n + len(old) + 1, common.dtype)
        wider[n:-1][old] = common[n:-1]
        # New suffixes and those behind them, of one first symbol with the one before.
        behind = at + 1
        behind = behind[behind < len(old)]
        touched = np.concatenate((at, behind[old[behind]]))
        touched = touched[touched > 0]
        touched = touched[before[touched] >> kind(bits) == before[touched - 1] >> kind(bits)]
        wider[n + touched] = _least_between(common, (before[touched - 1] & places) + 1, (before[touched] & places) + 1) + 1
        further = np.zeros(n + len(moved), kind)  # by how many new ones each place moves on
        further[n:] = np.repeat(np.arange(len(fresh) + 1, dtype=kind), np.diff(ahead, prepend=0, append=len(moved)))
        before += further.take(before & places)
        place[active] = n + at
        common = wider
    longer, state, place = np.empty(n + len(before), np.int64), np.arange(n + len(before)), np.arange(n)
    longer[before & places] = np.arange(n, n + len(before))
    for r in range(int(size.max(initial=0))):
        active = np.flatnonzero(size > r)
        place[active] = longer[place[active]]
        state[place[active]] = (r + 1) * n + active
    reach, string = np.divmod(state, max(n, 1))
    keep = reach >= length
    klass = np.cumsum(common[:-1] < length)[keep]
    return string[keep], size[string[keep]] - reach[keep], distinct_at(klass)[2]


def column_sort(strings: list[bytes], length: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(string, offset, class) of every suffix of at least length bytes, in order; suffixes of one class share length bytes.

    Round r inserts the suffix of r bytes of each string into the collection. The new
    suffixes' places follow from how often each symbol stands in the transform up to their
    predecessors; the common prefix of two neighbours that begin with one symbol is one
    more than the least between their predecessors, so no text is compared. Beyond
    SORT_BYTES suffixes stand in files; there one is a word of its symbol of the transform,
    its own length and its string."""
    n, size = len(strings), np.array([len(s) for s in strings], np.int64)
    # Bytes of UTF-8 stay below 0xF6, so one more each leaves 0 for the ends.
    data = np.frombuffer(b"".join(strings), np.uint8) + np.uint8(1)
    if 30 * int(size.sum()) + 6 * n * (int(size.max(initial=0)) + 1) <= SORT_BYTES:
        return _in_memory(data, size, length)
    word, of_owner = (np.uint32, 16) if n <= 1 << 16 and size.max(initial=0) < 256 else (np.uint64, 32)
    top = 8 * np.dtype(word).itemsize - 8
    owners, lengths = word((1 << of_owner) - 1), word((1 << (top - of_owner)) - 1)
    end = np.cumsum(size)
    most = np.uint8 if size.max(initial=0) < 256 else np.uint32

    def words(active, r):
        ahead = data[np.maximum(end[active] - r - 1, 0)] if len(data) else np.zeros(len(active), np.uint8)
        symbol = np.where(size[active] > r, ahead, 0).astype(word)
        return symbol << word(top) | word(r << of_owner) | active.astype(word)

    def symbols(x):
        return (x >> word(top)).astype(np.int64)

    first = words(np.arange(n), 0)
    column, totals = _Column(first, np.zeros(n, most)), np.bincount(symbols(first), minlength=256)
    for r in range(1, int(size.max(initial=0)) + 1):
        seen, found, at = _Occurrences(totals, n), [], 0
        for state, common in column.segments():
            at += len(state)
            fresh = (state >> word(of_owner) & lengths) == r - 1
            place, least, index = seen.read(state, common, fresh, at == column.size)
            found.append((place, least, np.where(index < 0, -1, (state[index] & owners).astype(np.int64))))
        place, least, owner = (np.concatenate(x) for x in zip(*found, strict=True))
        order = np.argsort(place)
        place, least, owner = place[order], least[order], owner[order]
        new = owner >= 0
        fresh, ahead = words(owner[new], r), place[new] - np.arange(int(new.sum()))  # ahead of which old suffix each goes
        totals += np.bincount(symbols(fresh), minlength=256)
        grown, at, done = None, 0, 0
        for state, common in column.segments():
            to = np.searchsorted(ahead, at + len(state), side="right" if at + len(state) == column.size else "left")
            spot = ahead[done:to] - at
            wider = len(state) + len(spot)
            here = spot + np.arange(len(spot))
            old = np.ones(wider, bool)
            old[here] = False
            both = np.empty(wider, word), np.zeros(wider, most)
            both[0][old], both[0][here], both[1][old] = state, fresh[done:to], common
            a, b = np.searchsorted(place, [at + done, at + done + wider])
            both[1][place[a:b] - at - done] = least[a:b]
            if grown is None:
                grown = _Column(*both)
            else:
                grown.add(*both)
            at, done = at + len(state), to
        column.close()
        column = grown
    parts, classes = [], 0
    for state, common in column.segments():
        klass = np.cumsum(common < length) + classes
        classes = int(klass[-1]) if len(klass) else classes
        reach = (state >> word(of_owner) & lengths).astype(np.int64)
        keep = reach >= length
        string = (state[keep] & owners).astype(np.int64)
        parts.append((string, size[string] - reach[keep], klass[keep]))
    column.close()
    string, offset, klass = (np.concatenate(x) for x in zip(*parts, strict=True))
    return string, offset, distinct_at(klass)[2]


def _sort(length: int):
    """For each chunk's strings of a bucket, where some window has a smaller document elsewhere: the windows' smallest."""

    def run(group: pa.Table) -> pa.Table:
        bucket = group.column("bucket")[0].as_py()
        messages = [(c, *_unpack(b)) for c, b in zip(group.column("chunk").to_pylist(), group.column("blob").to_pylist(), strict=True)]
        number: dict[bytes, int] = {}
        for *_, strings in messages:
            for s in strings:
                number.setdefault(s, len(number))
        numbers = [np.array([number[s] for s in strings], np.int64) for *_, strings in messages]
        least, key = np.full(len(number), np.iinfo(np.int64).max), np.empty(len(number), np.uint32)
        for (_, _, low, keys, _), at in zip(messages, numbers, strict=True):
            np.minimum.at(least, at, low)
            key[at] = keys
        known, order = list(number), np.argsort(key, kind="stable")
        windows = np.array([len(s) - length + 1 for s in known], np.int64)
        begin = np.concatenate(([0], np.cumsum(windows)))
        of_window = np.repeat(least, windows)
        # Keys in order of their longest string: a batch takes as many rounds as its longest has bytes.
        first = np.flatnonzero(np.diff(key[order].astype(np.int64), prepend=-1))
        longest = np.repeat(np.maximum.reduceat(windows[order], first), np.diff(first, append=len(order)))
        order = order[np.argsort(longest, kind="stable")]
        first = np.flatnonzero(np.diff(key[order].astype(np.int64), prepend=-1))
        cuts = np.append(first[np.flatnonzero(np.diff(first // BATCH, prepend=-1))], len(order))
        for i, j in zip(cuts[:-1], cuts[1:], strict=True):
            some = order[i:j]
            string, offset, klass = column_sort([known[i] for i in some.tolist()], length)
            string = some[string]
            smallest = np.full(klass[-1] + 1, np.iinfo(np.int64).max)
            np.minimum.at(smallest, klass, least[string])
            of_window[begin[string] + offset] = smallest[klass]
        lowest = np.minimum.reduceat(of_window, begin[:-1])
        rows = []
        for (chunk, at, low, _, _), g in zip(messages, numbers, strict=True):
            told = np.flatnonzero(lowest[g] < low)
            if len(told):
                n = windows[g[told]]
                where = np.repeat(begin[g[told]] - (np.cumsum(n) - n), n) + np.arange(n.sum())
                rows.append((chunk, bucket, _pack((at[told], of_window[where]))))
        return _table(rows, _ROWS)

    return run


_FINAL = {"doc_id": pa.int64(), "blob": pa.binary()}


def _remove(buckets: int, length: int):
    def run(docs: pa.Table, answers: pa.Table) -> pa.Table:
        if not docs.num_rows:
            return _table([], _FINAL)
        answers = list(zip(answers.column("kind").to_pylist(), answers.column("bucket").to_pylist(), answers.column("blob").to_pylist(), strict=True))
        have = Strings(docs, {b: blob for kind, b, blob in answers if kind == 0}, buckets, length)
        windows = np.array([len(s) for s in have.strings], np.int64) - length + 1
        begin = np.concatenate(([0], np.cumsum(windows)))
        of_window = np.repeat(have.least, windows)
        for kind, _, blob in answers:
            if kind == 1:
                at, low = _unpack(blob)
                n = windows[at]
                where = np.repeat(begin[at] - (np.cumsum(n) - n), n) + np.arange(len(low))
                of_window[where] = np.minimum(of_window[where], low)
        n = windows[have.string]
        step = np.arange(n.sum()) - np.repeat(np.cumsum(n) - n, n)
        earlier = of_window[np.repeat(begin[have.string], n) + step] < np.repeat(have.ids[have.text], n)
        hit = (np.repeat(have.place, n) + step)[earlier]
        cover = np.bincount(hit, minlength=len(have.data) + 1) - np.bincount(hit + length, minlength=len(have.data) + 1)
        gone, rows = np.cumsum(cover)[:-1] > 0, []
        for doc, a, b in zip(have.ids.tolist(), have.offsets[:-1].tolist(), have.offsets[1:].tolist(), strict=True):
            g, text = gone[a:b], have.data[a:b]
            edges = np.flatnonzero(np.diff(g.astype(np.int8), prepend=0, append=0)).astype("<i8")
            whole = hashlib.sha256(text.tobytes()).hexdigest()
            kept = hashlib.sha256(text[~g].tobytes()).hexdigest() if len(edges) else whole
            rows.append((doc, pickle.dumps((len(g), int(g.sum()), len(edges) // 2, kept, whole, edges.tobytes()))))
        return _table(rows, _FINAL)

    return run


def _unpacked(batches):
    for batch in batches:
        got = [pickle.loads(x) for x in batch.column(1).to_pylist()]
        spans = [[{"start": a, "stop": b} for a, b in np.frombuffer(x[5], "<i8").reshape(-1, 2).tolist()] for x in got]
        kind = pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())]))
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), *(pa.array([x[i] for x in got], pa.int64()) for i in range(3)), *(pa.array([x[i] for x in got], pa.string()) for i in (3, 4)), pa.array(spans, kind)],
            ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256", "text_sha256", "removed"],
        )


def spans(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256, text_sha256, removed (array of byte ranges) of every row."""
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))
    chunks = chunk_count(docs, CHUNK_BYTES)
    tasks = task_count(docs, 8 << 20)
    by = lambda df, column: df.repartition(tasks, column).groupBy(column)
    dealt = rows.filter("doc_id IS NOT NULL").withColumn("chunk", F.pmod(F.xxhash64("doc_id"), chunks)).repartition(tasks, "chunk")
    asked = dealt.groupBy("chunk").applyInArrow(_ask(chunks, length), "chunk long, bucket long, blob binary")
    told = by(asked, "bucket").applyInArrow(_answer, "chunk long, bucket long, blob binary")
    strings = dealt.groupBy("chunk").cogroup(by(told, "chunk")).applyInArrow(_cut(chunks, length), _DDL)
    lows = by(strings, "bucket").applyInArrow(_sort(length), _DDL)
    answers = told.withColumn("kind", F.lit(0)).union(lows.withColumn("kind", F.lit(1)))
    # One query, so that the shuffle of the texts serves all three visits to the chunks.
    done = dealt.groupBy("chunk").cogroup(by(answers, "chunk")).applyInArrow(_remove(chunks, length), "doc_id long, blob binary")
    out = done.mapInArrow(_unpacked, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string, text_sha256 string, removed array<struct<start:long,stop:long>>")
    no_id = rows.filter("doc_id IS NULL").select("doc_id", F.encode(F.coalesce("text", F.lit("")), "UTF-8").alias("b"))
    return out.union(no_id.select("doc_id", F.length("b").cast("long"), F.lit(0).cast("long"), F.lit(0).cast("long"), F.sha2("b", 256), F.sha2("b", 256), F.array().cast("array<struct<start:long,stop:long>>")))


def clean(docs: DataFrame, length: int = LENGTH, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without the bytes that an earlier document has; other rows and columns as they are.

    What is left of a character that a removal splits goes with it."""
    own, sha, ranges, hashed = fresh(docs, "own_id", "own_sha", "ranges", "sha")
    found = spans(docs, length, id_col, text_col).filter("n_removed > 0")
    gone = found.select(F.col("doc_id").alias(own), F.col("text_sha256").alias(sha), F.col("removed").alias(ranges)).dropDuplicates([own, sha])
    marked = docs.withColumn(hashed, F.sha2(F.col(text_col).cast("binary"), 256))
    same = (F.col(id_col).cast("long") == F.col(own)) & (F.col(hashed) == F.col(sha))
    joined = marked.join(gone, same, "left").select(*[F.col(f"`{c}`") for c in docs.columns], ranges)
    at = docs.columns.index(text_col)

    def cut(batches):
        for batch in batches:
            text, ranges = batch.column(at).to_pylist(), batch.column(len(batch.columns) - 1).to_pylist()
            for i, spans_ in enumerate(ranges):
                if spans_:
                    raw, done, kept = text[i].encode(), 0, []
                    for s in spans_:
                        kept.append(raw[done : s["start"]])
                        done = s["stop"]
                    text[i] = b"".join([*kept, raw[done:]]).decode(errors="ignore")  # what is left of a split character goes
            columns = list(batch.columns)[:-1]
            columns[at] = pa.array(text, batch.column(at).type)
            yield pa.RecordBatch.from_arrays(columns, docs_names)

    docs_names = docs.columns
    return joined.mapInArrow(cut, docs.schema)
