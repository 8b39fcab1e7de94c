"""Byte-level BPE encoding and decoding by a shuffle of distinct words.

A chunk is some megabytes of a task's texts. Its texts are cut into stretches where
words surely part (before a blank between two characters that are not white space),
and each distinct stretch into its words, the pre-tokens of the pattern; so every word
of every text has its place: text, stretch, word. A chunk's distinct words go out in
messages by bucket of a hash and meet there, where each distinct word of all texts is
encoded once; the ids return to their chunk, join the words' numbers and are put
together in order of position. A word is sent once a chunk at most, so no word is hot,
and what a bucket gets is distinct words. Texts themselves are not shuffled.

The two sides cut chunks alike, in separate passes, and a chunk's name is a hash of
its dictionary. Should an input give its rows in another order the second time (a lost
executor before a non-deterministic plan), a chunk finds no answers and encodes its
words on the spot: results never depend on it.

Decoding joins ids with the table of token bytes: the table has one row for each id,
in order, so the join is a gather, and its size is that of the vocabulary.

Defined results: null and empty texts have no ids. Null ids and repeated rows are
returned each. Any white space, control characters, texts without a blank and very
long words are exact. No rows: no rows. Other columns than id and text are left out."""

from __future__ import annotations

import base64
import hashlib
import pickle
import re
import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import regex
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import chunk_count, extended, release, slices, task_count, utf8_view, without

CHUNK_BYTES = 16 << 20
#: Ids that are put together at a time.
RUN_IDS = 1 << 20
#: Characters whose kind is the same in every version of Unicode's tables; a stretch with others goes out whole.
_SURE = re.compile("[\t-\r -~\x85\xa0-\u024f\u0391-\u03a1\u03a3-\u03c9\u0410-\u044f\u2000-\u200a\u2010-\u2027\u2030-\u203a\u3000-\u3002\u3041-\u3096\u30a1-\u30fa\u4e00-\u9fa5\uac00-\ud7a3]*")


class Bpe:
    def __init__(self, ranks: bytes, pattern: str):
        import tiktoken

        table = {base64.b64decode(a): int(b) for a, b in map(bytes.split, ranks.splitlines()) if a}
        self.encoding = tiktoken.Encoding("ranks", pat_str=pattern, mergeable_ranks=table, special_tokens={})

    def encode(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all words one after another, ids of each word), for words that the pattern leaves whole."""
        ids = [self.encoding.encode_ordinary(w) for w in words]
        return np.fromiter((i for x in ids for i in x), np.uint32), np.array([len(x) for x in ids], np.int64)


class TokenBytes:
    """The table of token bytes, a row for each id."""

    def __init__(self, ranks: bytes):
        table = {int(b): base64.b64decode(a) for a, b in map(bytes.split, ranks.splitlines()) if a}
        self.rows = pa.array([table.get(i, b"") for i in range(max(table, default=-1) + 1)], pa.large_binary())

    def join(self, ids: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(bytes of all ids one after another, where each id's begin, and their end)."""
        got = self.rows.take(pa.array(ids.astype(np.int64)))
        _, offsets, data = got.buffers()
        at = np.frombuffer(offsets, np.int64)[: len(ids) + 1] if len(ids) else np.zeros(1, np.int64)
        return (np.frombuffer(data, np.uint8) if data else np.zeros(0, np.uint8)), at


def _odd(stretch: str) -> bool:
    return not stretch or stretch[0].isspace() or stretch[-1].isspace()


def split_stretches(column: pa.Array) -> tuple[list[str], np.ndarray, np.ndarray]:
    """(distinct stretches, each text's stretches as numbers one after another, how many each text has).

    All but a text's first stretch begin with their blank; an empty text has one, which is empty."""
    column = column.fill_null("").cast(pa.large_string())
    split = pc.split_pattern(column, " ")
    coded = split.flatten().dictionary_encode()
    found, code = coded.dictionary.to_pylist(), coded.indices.to_numpy().astype(np.int64)
    size = np.diff(split.offsets.to_numpy())
    begin = np.cumsum(size) - size
    # With a number of its own for each stretch that begins a text: twice its number, and one more elsewhere.
    code = 2 * code + 1
    code[begin] -= 1
    odd = np.array([_odd(x) for x in found], bool)
    beside = np.flatnonzero(np.add.reduceat(odd[code >> 1], begin) > 0) if len(size) else []
    more: dict[str, int] = {}
    if len(beside):
        parts, done = [], 0
        for i in beside.tolist():  # what is beside white space stays with its neighbours
            a, b = int(begin[i]), int(begin[i] + size[i])
            parts.append(code[done:a])
            merged = _merged([found[c] for c in (code[a:b] >> 1).tolist()])
            parts.append(np.array([2 * len(found) + more.setdefault(x, len(more)) for x in merged], np.int64))
            size[i], done = len(merged), b
        code = np.concatenate([*parts, code[done:]])
    used = np.flatnonzero(np.bincount(code, minlength=1)) if len(code) else np.zeros(0, np.int64)
    late = list(more)
    names = [late[c - 2 * len(found)] if c >= 2 * len(found) else f" {found[c >> 1]}" if c & 1 else found[c >> 1] for c in used.tolist()]
    place = np.zeros(int(used[-1]) + 1 if len(used) else 1, np.int64)
    place[used] = np.arange(len(used))
    return names, place[code], size


def _merged(parts: list[str]) -> list[str]:
    """A text's blank-separated parts as stretches, those beside white space together."""
    out, last = [[parts[0]]], _odd(parts[0])
    for w in parts[1:]:
        now = _odd(w)
        if now or last:
            out[-1].append(" " + w)
        else:
            out.append([" " + w])
        last = now
    return ["".join(x) for x in out]


def _chunks(batches: Iterator[pa.RecordBatch], at: int) -> Iterator[pa.RecordBatch]:
    """A task's rows, gathered up to CHUNK_BYTES of text."""
    held, size = [], 0

    def gathered() -> pa.RecordBatch:
        return pa.Table.from_batches(held).combine_chunks().to_batches()[0]

    for batch in batches:
        for part in slices(batch, at, CHUNK_BYTES):
            n = len(utf8_view(part.column(at))[0])
            if held and size + n > CHUNK_BYTES:
                yield gathered()
                held, size = [], 0
            held.append(part)
            size += n
    if held:
        yield gathered()
    held.clear()
    release()


_STOPS = ".,;:!?"


def _split(stretches: list[str], words: regex.Pattern) -> list[list[str]]:
    """The words of each stretch. Letters of ASCII, with a stop behind them or not, need no search where the pattern says so."""
    probes = [" ab", "aBc", " ABC", *(f" aB{x}" for x in _STOPS)]
    easy = all(words.findall(x) == ([x[:-1], x[-1]] if x[-1] in _STOPS else [x]) for x in probes)
    out = []
    for s in stretches:
        t = s[1:] if s[:1] == " " else s
        if easy and t.isascii() and t.isalpha():
            out.append([s])
        elif easy and t[-1:] in _STOPS and t.isascii() and t[:-1].isalpha():
            out.append([s[:-1], s[-1]])
        elif _SURE.fullmatch(s):
            out.append(words.findall(s))
        else:
            out.append([s])
    return out


class Chunk:
    """A chunk's distinct words by bucket, and which words its stretches and which stretches its texts have."""

    def __init__(self, column: pa.Array, words: regex.Pattern, buckets: int):
        stretches, self.code, self.size = split_stretches(column)
        split = _split(stretches, words)
        coded = pa.array([w for x in split for w in x], pa.large_string()).dictionary_encode()
        known = coded.dictionary.to_pylist()
        bucket = np.array([zlib.crc32(w.encode()) % buckets for w in known], np.int64)
        order = np.argsort(bucket, kind="stable")
        place = np.empty(len(order), np.int64)
        place[order] = np.arange(len(order))
        self.words, self.flat, self.length = [known[i] for i in order.tolist()], place[coded.indices.to_numpy()], np.array([len(x) for x in split], np.int64)
        bucket = bucket[order]
        edge = np.flatnonzero(np.diff(bucket, prepend=-1, append=-1)).tolist()
        self.parts = [(int(bucket[a]), self.words[a:b]) for a, b in zip(edge[:-1], edge[1:], strict=True)]
        name = hashlib.blake2b(digest_size=8)
        for b, some in self.parts:
            name.update(pickle.dumps((b, some)))
        self.name = int.from_bytes(name.digest(), "little", signed=True)


def _asking(pattern: str, buckets: int):
    def ask(batches):
        words = regex.compile(pattern)
        for part in _chunks(batches, 1):
            chunk = Chunk(part.column(1), words, buckets)
            yield pa.RecordBatch.from_arrays(
                [pa.array([chunk.name] * len(chunk.parts), pa.int64()), pa.array([b for b, _ in chunk.parts], pa.int64()), pa.array([_pack(x) for _, x in chunk.parts], pa.binary())],
                ["chunk", "bucket", "blob"],
            )

    return ask


def _planes(x: np.ndarray) -> bytes:
    """32-bit numbers, byte by byte: of small ones the upper bytes are almost empty."""
    return x.astype("<u4").view(np.uint8).reshape(-1, 4).T.tobytes()


def _of_planes(x: bytes) -> np.ndarray:
    return np.ascontiguousarray(np.frombuffer(x, np.uint8).reshape(4, -1).T).view("<u4").reshape(-1)


def _numbering(pattern: str, buckets: int):
    def number(batches):
        words = regex.compile(pattern)
        for part in _chunks(batches, 1):
            chunk = Chunk(part.column(1), words, buckets)
            often = np.argsort(-np.bincount(chunk.code, minlength=len(chunk.length)), kind="stable")  # frequent stretches get small numbers
            rank = np.empty_like(often)
            rank[often] = np.arange(len(often))
            first = np.cumsum(chunk.length) - chunk.length
            flat = chunk.flat[_runs(first[often], chunk.length[often])]
            state = (part.column(0).to_pylist(), chunk.parts, _planes(flat), chunk.length[often].astype(np.uint32), chunk.size.astype(np.uint32), _planes(rank[chunk.code]))
            yield pa.RecordBatch.from_arrays([pa.array([chunk.name], pa.int64()), pa.array([_pack(state)], pa.binary())], ["chunk", "blob"])

    return number


def _runs(first: np.ndarray, length: np.ndarray) -> np.ndarray:
    """The places first[i], first[i] + 1, ... of all runs, one run after another."""
    return np.arange(int(length.sum())) + np.repeat(first - (np.cumsum(length) - length), length)


def _pack(x) -> bytes:
    return zstandard.ZstdCompressor(level=3).compress(pickle.dumps(x))


def _unpack(blob: bytes):
    return pickle.loads(zstandard.ZstdDecompressor().decompress(blob))


def _slim(ids: np.ndarray) -> np.ndarray:
    return ids.astype("<u2") if ids.max(initial=0) < 1 << 16 else ids.astype("<u4")


def _texts_ids(state, told: dict[int, bytes], bpe) -> Iterator[tuple[list, np.ndarray, np.ndarray]]:
    """(document ids, token ids one after another, token ids of each) of some of a chunk's texts at a time."""
    docs, parts, flat, length, size, code = state
    ids, count = [], []
    for bucket, words in parts:
        if bucket in told:
            n, some = _unpack(told[bucket])
        else:
            some, n = bpe().encode(words)
        ids.append(some.astype(np.uint32))
        count.append(n.astype(np.int64))
    none = [np.zeros(0, np.uint32)]
    ids, count = np.concatenate(ids or none), np.concatenate(count or none).astype(np.int64)
    # Words' ids to stretches' ids.
    flat, length = _of_planes(flat), length.astype(np.int64)
    begin = np.cumsum(count) - count
    per_word = count[flat]
    ids = ids[_runs(begin[flat], per_word)]
    edge = np.concatenate(([0], np.cumsum(per_word)))
    stop = np.cumsum(length)
    count = edge[stop] - edge[stop - length]
    begin = np.cumsum(count) - count
    # Stretches' ids to texts' ids, a bounded number at a time.
    code, size = _of_planes(code), size.astype(np.int64)
    stop = np.cumsum(size)
    weight = np.add.reduceat(np.append(count[code], 0), stop - size) if len(size) else size
    weight = np.where(size > 0, weight, 0)
    a = 0
    while a < len(docs):
        b = max(a + 1, a + int(np.searchsorted(np.cumsum(weight[a : a + RUN_IDS]), RUN_IDS, side="right")))
        some = code[stop[a] - size[a] : stop[b - 1]]
        yield docs[a:b], ids[_runs(begin[some], count[some])], weight[a:b]
        a = b


def encode(docs: DataFrame, ranks: bytes, pattern: str, id_col: str = "doc_id", text_col: str = "text", digest: bool = False) -> DataFrame:
    """doc_id and ids (array of int), or with digest the counts and hashes of ids and decoded bytes."""
    sc = docs.sparkSession.sparkContext
    held = sc.broadcast((ranks, pattern))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text"))

    def encode_words(group: pa.Table) -> pa.Table:
        """Each distinct word of a bucket once, for all chunks that ask."""
        asked, number = [_unpack(x) for x in group.column("blob").to_pylist()], {}
        for words in asked:
            for w in words:
                number.setdefault(w, len(number))
        ids, count = _bpe(held).encode(list(number))
        begin = np.cumsum(count) - count
        out = []
        for words in asked:
            at = np.fromiter((number[w] for w in words), np.int64, len(words))
            out.append(_pack((_slim(count[at]), _slim(ids[_runs(begin[at], count[at])]))))
        return pa.table([group.column("chunk"), group.column("bucket"), pa.array(out, pa.binary())], ["chunk", "bucket", "blob"])

    def assemble(numbered: pa.Table, answers: pa.Table) -> pa.Table:
        out = []
        told = dict(zip(answers.column("bucket").to_pylist(), answers.column("blob").to_pylist(), strict=True))
        for blob in numbered.column("blob"):
            for names, ids, count in _texts_ids(_unpack(blob.as_py()), told, lambda: _bpe(held)):
                stop = np.cumsum(count)
                if digest:
                    raw, (text, at) = memoryview(ids.tobytes()), _token_bytes(held).join(ids)
                    plain = memoryview(text)
                    for doc, a, b in zip(names, (stop - count).tolist(), stop.tolist(), strict=True):
                        out.append((doc, b - a, hashlib.sha256(raw[4 * a : 4 * b]).hexdigest(), hashlib.sha256(plain[at[a] : at[b]]).hexdigest()))
                else:
                    out += zip(names, np.split(ids.astype(np.int32), stop[:-1]), strict=True)
        columns = list(zip(*out, strict=True)) or [()] * len(kinds)
        return pa.table([pa.array(c, k) for c, k in zip(columns, kinds.values(), strict=True)], names=list(kinds))

    if digest:
        kinds = {"doc_id": pa.int64(), "n_tokens": pa.int64(), "ids_sha256": pa.string(), "decoded_sha256": pa.string()}
        schema = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
    else:
        kinds, schema = {"doc_id": pa.int64(), "ids": pa.list_(pa.int32())}, "doc_id long, ids array<int>"
    buckets, tasks = chunk_count(docs, 1 << 20, 32), task_count(docs)
    asked = rows.mapInArrow(_asking(pattern, buckets), "chunk long, bucket long, blob binary")
    answers = asked.repartition(tasks, "bucket").groupBy("bucket").applyInArrow(encode_words, "chunk long, bucket long, blob binary")
    numbered = rows.mapInArrow(_numbering(pattern, buckets), "chunk long, blob binary")
    return numbered.repartition(tasks, "chunk").groupBy("chunk").cogroup(answers.repartition(tasks, "chunk").groupBy("chunk")).applyInArrow(assemble, schema)


_made: dict = {}


def _once(kind: str, held, make):
    """A worker's encoder or table, made once for each broadcast."""
    key = kind, hash(held.value)
    if key not in _made:
        for old in [k for k in _made if k[1] != key[1]]:
            del _made[old]
        _made[key] = make(*held.value)
    return _made[key]


def _bpe(held) -> Bpe:
    return _once("bpe", held, Bpe)


def _token_bytes(held) -> TokenBytes:
    return _once("bytes", held, lambda ranks, _: TokenBytes(ranks))


def decode(encoded: DataFrame, ranks: bytes, ids_col: str = "ids") -> DataFrame:
    """encoded with a column decoded (binary): ids joined with the table of token bytes. Null ids: no bytes.

    A column named decoded gives way."""
    encoded = without(encoded, "decoded")
    held, at = encoded.sparkSession.sparkContext.broadcast((ranks, "")), encoded.columns.index(ids_col)

    def run(batches):
        for batch in batches:
            column = batch.column(at)
            size = pc.fill_null(pc.list_value_length(column), 0).to_numpy(zero_copy_only=False).astype(np.int64)
            text, where = _token_bytes(held).join(column.flatten().to_numpy(zero_copy_only=False))
            stop = np.cumsum(size)
            out = [text[where[a] : where[b]].tobytes() for a, b in zip((stop - size).tolist(), stop.tolist(), strict=True)]
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(out, pa.binary())], [*batch.schema.names, "decoded"])

    return encoded.mapInArrow(run, extended(encoded.schema, "decoded binary"))
