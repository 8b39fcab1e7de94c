"""The operators' results written plainly, a document at a time."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

from shelljoin.llm import langid, secretscan

WORD = re.compile(r"[^\x20\x09-\x0D]+")
LOWER = str.maketrans({chr(c): chr(c + 32) for c in range(65, 91)})


def crc(doc, modulus):
    return zlib.crc32(str(doc).encode()) % modulus


# --- language ---------------------------------------------------------------------------------


def grams(text):
    """Counts of runs of one to three letters, blanks between words counting in the longer ones."""
    words = "".join(c if c.isalpha() else " " for c in (text or "").lower()).split()
    line = " " + "".join(w + " " for w in words) if words else ""
    out = Counter(c for c in line if c != " ")
    for n in (2, 3):
        out.update(line[i : i + n] for i in range(len(line) - n + 1))
    return out


def _order(counts, size):
    """N-grams by count, ties by the packed key: the same order as the code points of the reversed padding."""
    key = lambda g: sum(ord(c) << (21 * (len(g) - 1 - i)) for i, c in enumerate(g))
    return sorted(counts, key=lambda g: (-counts[g], key(g)))[:size]


class Languages:
    def __init__(self, rows, size=langid.PROFILE_SIZE):
        counts = defaultdict(Counter)
        for text, lang in rows:
            if lang is not None:
                counts[lang].update(grams(text))
        self.size = size
        self.place = {lang: {g: i for i, g in enumerate(_order(c, size))} for lang, c in counts.items() if c}

    def predict(self, text):
        mine = _order(grams(text), self.size)
        if not mine or not self.place:
            return "und", 0.0
        away = {lang: sum(abs(p[g] - i) if g in p else self.size for i, g in enumerate(mine)) for lang, p in self.place.items()}
        best = min(away, key=lambda lang: (away[lang], lang))
        return best, 1 - away[best] / (self.size * len(mine))


# --- near copies ------------------------------------------------------------------------------


def shingles(text):
    w = WORD.findall((text or "").translate(LOWER))
    return {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def groups(rows, least):
    """{row number: smallest id reachable} of rows (id, text); null ids and empty sets alone."""
    sets = [shingles(t) for _, t in rows]
    root = {d: d for d, _ in rows if d is not None}

    def find(d):
        while root[d] != d:
            d = root[d]
        return d

    for i, (a, _) in enumerate(rows):
        for j in range(i):
            b = rows[j][0]
            if a is not None and b is not None and sets[i] and sets[j] and least[1] * len(sets[i] & sets[j]) >= least[0] * len(sets[i] | sets[j]):
                x, y = find(a), find(b)
                root[max(x, y)] = min(x, y)
    return [None if d is None else find(d) if sets[i] else d for i, (d, _) in enumerate(rows)], [len(s) for s in sets]


# --- repeated strings -------------------------------------------------------------------------


def repeated(rows, length=50):
    """For each row (id, text), which of its bytes an earlier id has."""
    first = {}
    for d, t in rows:
        raw = (t or "").encode()
        for k in range(len(raw) - length + 1 if d is not None else 0):
            first[raw[k : k + length]] = min(d, first.get(raw[k : k + length], d))
    out = []
    for d, t in rows:
        raw = (t or "").encode()
        gone = bytearray(len(raw))
        for k in range(len(raw) - length + 1 if d is not None else 0):
            if first[raw[k : k + length]] < d:
                gone[k : k + length] = b"\1" * length
        out.append((raw, bytes(gone)))
    return out


# --- secrets ----------------------------------------------------------------------------------


def secrets(text):
    """(kind, start, end) of every rule's matches, by start and then rule."""
    found = []
    for k, rule in enumerate(secretscan.BASE_RULES + secretscan.MORE_RULES):
        for m in re.compile(rule.pattern, re.A | re.I if rule.any_case else re.A).finditer(text or ""):
            if not rule.least or len(m[rule.least[0]]) >= rule.least[1]:
                found.append((m.start(), k, rule.kind, m.end()))
    return [(kind, a, b) for a, _, kind, b in sorted(found)]


def digest(spans):
    return hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in spans if k in ("assign", "access", "hex")).encode()).hexdigest()


def redacted(text):
    out, done = "", 0
    for kind, a, b in secrets(text):
        if a >= done:
            out += text[done:a] + f"[{kind.upper()}]"
        done = max(done, b)
    return None if text is None else out + text[done:]
