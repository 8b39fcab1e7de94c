"""Ids of many words at once under a byte-level BPE vocabulary with word ends.

All words of one length form a matrix of symbols. Each step finds every word's pair
of least rank (the leftmost of equals), merges it and closes the gap, until no word
has a pair that merges. Words of letters of Latin-1, ASCII digits and punctuation go
this way; any others go to the tokenizer library, which defines the results."""

from __future__ import annotations

import json
import re

import numpy as np

#: Characters whose normal form, letter case and kind need no Unicode tables.
_PLAIN = re.compile(r"[!-~À-ÖØ-öø-ÿ]+")
#: The vocabulary's own split, on lower-cased plain words.
_SPLIT = "'s|'t|'re|'ve|'m|'ll|'d|[\\p{L}]+|[\\p{N}]|[^\\s\\p{L}\\p{N}]+"
_PARTS = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[a-zà-öø-ÿß]+|[0-9]|[^a-z0-9à-öø-ÿß]+")
_NONE = np.int64(1) << 40
_STOPS = frozenset(".,;:!?")


class MatrixBpe:
    def __init__(self, file: bytes):
        from tokenizers import Tokenizer

        self.library = Tokenizer.from_str(file.decode())
        #: Strings that the library takes for one token wherever a text has them.
        self.special = frozenset(t.content for t in self.library.get_added_tokens_decoder().values())
        self.find_special = re.compile("|".join(map(re.escape, sorted(self.special, key=len, reverse=True))) or "(?!)")
        spec = json.loads(file)
        model, split = spec["model"], spec["pre_tokenizer"]["pretokenizers"][0]
        vocab, end = model["vocab"], model["end_of_word_suffix"]
        plain = (
            [x["type"] for x in spec["normalizer"]["normalizers"]] == ["NFC", "Replace", "Lowercase"]
            and split["pattern"] == {"Regex": _SPLIT}
            and split["invert"]
            and not model["ignore_merges"]
        )
        self.parts = _PARTS if plain else None
        shown = [b for b in range(256) if 33 <= b <= 126 or 161 <= b <= 172 or b >= 174]
        char = {b: chr(b) for b in shown} | {b: chr(256 + i) for i, b in enumerate(b for b in range(256) if b not in set(shown))}
        self.inner = np.array([vocab[char[b]] for b in range(256)], np.int64)
        self.last = np.array([vocab[char[b] + end] for b in range(256)], np.int64)
        merges = [m.split(" ") if isinstance(m, str) else m for m in model["merges"]]
        pairs = np.array([vocab[a] << 20 | vocab[b] for a, b in merges], np.int64)
        order = np.argsort(pairs, kind="stable")
        self.pairs, self.ranks = pairs[order], order.astype(np.int64)
        self.merged = np.array([vocab[a + b] for a, b in merges], np.int64)
        self.known: dict[str, bytes] = {}

    def _rank(self, symbols: np.ndarray) -> np.ndarray:
        pair = symbols[:, :-1] << 20 | symbols[:, 1:]
        at = np.minimum(np.searchsorted(self.pairs, pair), len(self.pairs) - 1)
        return np.where(self.pairs[at] == pair, self.ranks[at], _NONE)

    def parts_ids(self, parts: list[str]) -> list[bytes]:
        """Little-endian 32-bit ids of parts that the split left whole."""
        raw = [p.encode() for p in parts]
        size = np.array([len(r) for r in raw])
        out: list[bytes] = [b""] * len(raw)
        for n in np.unique(size).tolist():
            if n > 64:
                continue
            rows = np.flatnonzero(size == n)
            symbols = np.frombuffer(b"".join(raw[i] for i in rows), np.uint8).reshape(-1, n)
            symbols = np.concatenate((self.inner[symbols[:, :-1]], self.last[symbols[:, -1:]]), axis=1)
            while len(rows):
                if symbols.shape[1] > 1:
                    rank = self._rank(symbols)
                    at = rank.argmin(axis=1)
                    least = rank[np.arange(len(rows)), at]
                    live = least < _NONE
                else:
                    live = np.zeros(len(rows), bool)
                ready, width = symbols[~live].astype("<u4").tobytes(), 4 * symbols.shape[1]
                for k, i in enumerate(rows[~live].tolist()):
                    out[i] = ready[k * width : (k + 1) * width]
                rows = rows[live]
                if not len(rows):
                    break
                symbols, at, least = symbols[live], at[live], least[live]
                column = np.arange(symbols.shape[1] - 1)
                closed = np.take_along_axis(symbols, column + (column > at[:, None]), axis=1)
                closed[np.arange(len(rows)), at] = self.merged[least]
                symbols = closed
        for i in np.flatnonzero(size > 64).tolist():
            out[i] = self._by_library([parts[i]])[0]
        return out

    def _by_library(self, words: list[str]) -> list[bytes]:
        return [np.array(e.ids, "<u4").tobytes() for e in self.library.encode_batch(words, add_special_tokens=False)]

    def encode(self, words: list[str], remembered: int) -> list[bytes]:
        """Ids of words without blanks or line feeds; a special string is a word of its own."""
        if len(self.known) > remembered:
            self.known.clear()
        known, fresh, odd, split = self.known, set(), [], []
        put = split.append
        for i, w in enumerate(words):
            head, tail = w[:-1], w[-1:]
            if not self.parts:
                put(())
                odd.append(i)
            elif w.isalpha() and (w.isascii() or max(w) <= "ÿ"):
                put(w.lower())
            elif tail in _STOPS and head.isalpha() and (head.isascii() or max(head) <= "ÿ"):
                put((head.lower(), tail))
            elif w not in self.special and _PLAIN.fullmatch(w):
                put(self.parts.findall(w.lower()))
            else:
                put(())
                if w:
                    odd.append(i)
        for parts in split:
            if type(parts) is str:
                if parts not in known:
                    fresh.add(parts)
            else:
                fresh.update(p for p in parts if p not in known)
        fresh = list(fresh)
        known.update(zip(fresh, self.parts_ids(fresh), strict=True))
        out = [known[x] if type(x) is str else b"".join([known[p] for p in x]) for x in split]
        for i, ids in zip(odd, self._by_library([words[i] for i in odd]) if odd else (), strict=True):
            out[i] = ids
        return out
