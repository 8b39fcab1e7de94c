"""Secret scans by one deterministic automaton for all rules.

Each rule's regular expression becomes a byte automaton; their union, free to start
at any byte, is made deterministic by subset construction over classes of bytes
that no rule tells apart, minimised by refining partitions, and laid out as one
transition array. One pass over the bytes moves many documents' states together (a
gather a step); once few long documents are left, each is walked alone. States
that accept name the rules that end there. From such an end, the rule's reversed
automaton walks back to the leftmost start and its own automaton forward to the
longest end, and the scan of that rule goes on behind it.

Defined results: null text is empty; matches of one rule don't overlap, of several
may; offsets are code points, ends exclusive. Repeated and extra columns are kept."""

from __future__ import annotations

import re
from collections.abc import Iterable
from dataclasses import dataclass
from re import _parser as parser

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import extended, release, slices, utf8_view, without

#: Lanes below which documents are walked one at a time.
FEW = 96
BATCH_BYTES = 4 << 20


@dataclass(frozen=True)
class Rule:
    """least: (group, shortest length of it), checked on each whole match; failing matches are dropped.

    Long minima belong there: counted by the automaton they multiply its states."""

    kind: str
    pattern: str
    any_case: bool = False
    least: tuple[int, int] | None = None


#: The fixed rules, then those that the scan adds.
BASE_RULES = (
    Rule("assign", r"(password|passwd|secret|token|api_?key)[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)", True, (2, 6)),
    Rule("access", r"AKIA[A-Z0-9]+", least=(0, 20)),
    Rule("hex", r"[0-9a-f]{6,}", least=(0, 24)),
)
MORE_RULES = (
    Rule("forge", r"gh[pousr]_[A-Za-z0-9]+", least=(0, 40)),
    Rule("chat", r"xox[abprs]-[A-Za-z0-9-]+", least=(0, 15)),
    Rule("pem", r"-----BEGIN (RSA |EC |DSA |OPENSSH |)PRIVATE KEY-----"),
)


class _Nfa:
    """Edges (bytes as a 256-bit mask, target) and empty moves."""

    def __init__(self):
        self.edges: list[list[tuple[int, int]]] = []
        self.empty: list[list[int]] = []

    def state(self) -> int:
        self.edges.append([])
        self.empty.append([])
        return len(self.edges) - 1

    def add(self, nodes, start: int, any_case: bool) -> int:
        for op, arg in nodes:
            name = str(op)
            if name in ("LITERAL", "IN", "NOT_LITERAL", "ANY"):
                end = self.state()
                self.edges[start].append((_mask(name, arg, any_case), end))
                start = end
            elif name == "SUBPATTERN":
                start = self.add(arg[3], start, any_case)
            elif name == "BRANCH":
                end = self.state()
                for branch in arg[1]:
                    self.empty[self.add(branch, start, any_case)].append(end)
                start = end
            elif name == "MAX_REPEAT":
                least, most, body = arg
                for _ in range(least):
                    start = self.add(body, start, any_case)
                if most == parser.MAXREPEAT:
                    loop = self.state()
                    self.empty[start].append(loop)
                    self.empty[self.add(body, loop, any_case)].append(loop)
                    start = loop
                else:
                    ends = [start]
                    for _ in range(most - least):
                        start = self.add(body, start, any_case)
                        ends.append(start)
                    end = self.state()
                    for x in ends:
                        self.empty[x].append(end)
                    start = end
            else:
                raise ValueError(f"a rule can't use {name}")
        return start


def _mask(name, arg, any_case: bool) -> int:
    one = lambda c: 1 << c | (1 << ord(chr(c).swapcase()) if any_case and c < 128 and chr(c).isalpha() else 0)
    if name == "ANY":
        return (1 << 256) - 1 & ~(1 << 10)
    if name == "LITERAL":
        return one(arg)
    if name == "NOT_LITERAL":
        return (1 << 256) - 1 & ~one(arg)
    bits, negate = 0, False
    for op, x in arg:
        if str(op) == "NEGATE":
            negate = True
        elif str(op) == "LITERAL":
            bits |= one(x)
        elif str(op) == "RANGE":
            for c in range(x[0], x[1] + 1):
                bits |= one(c)
        else:
            raise ValueError(f"a class can't hold {op}")
    return (1 << 256) - 1 & ~bits if negate else bits


class Automaton:
    """Minimal deterministic automaton. table[state * classes + class_of[byte]] is the next
    state; accepts[state] has a bit for each rule; states from first_accept on accept."""

    def __init__(self, rules: Iterable[Rule], anywhere: bool, backward: bool = False):
        nfa, starts, ends = _Nfa(), [], {}
        for i, rule in enumerate(rules):
            start = nfa.state()
            end = nfa.add(parser.parse(rule.pattern), start, rule.any_case)
            starts.append(start)
            ends[end] = ends.get(end, 0) | 1 << i
        if backward:
            back = _Nfa()
            for _ in nfa.edges:
                back.state()
            for s, edges in enumerate(nfa.edges):
                for mask, t in edges:
                    back.edges[t].append((mask, s))
                for t in nfa.empty[s]:
                    back.empty[t].append(s)
            nfa, starts, ends = back, list(ends), {starts[0]: 1}
        masks = {m for edges in nfa.edges for m, _ in edges}
        signature = [tuple(m >> b & 1 for m in sorted(masks)) for b in range(256)]
        kinds = {s: i for i, s in enumerate(dict.fromkeys(signature))}
        self.class_of = np.array([kinds[s] for s in signature], np.uint8)
        self.classes = len(kinds)
        example = [int(np.flatnonzero(self.class_of == i)[0]) for i in range(self.classes)]

        def closed(states) -> frozenset[int]:
            seen, stack = set(states), list(states)
            while stack:
                for t in nfa.empty[stack.pop()]:
                    if t not in seen:
                        seen.add(t)
                        stack.append(t)
            return frozenset(seen)

        moves = [[closed({t for m, t in edges if m >> b & 1}) for b in example] for edges in nfa.edges]
        begin = closed(starts)
        names, rows, todo = {begin: 0}, [], [begin]
        while todo:
            grown = []
            for subset in todo:
                row = []
                for c in range(self.classes):
                    target = frozenset().union(*(moves[s][c] for s in subset), begin if anywhere else ())
                    if target not in names:
                        names[target] = len(names)
                        grown.append(target)
                    row.append(names[target])
                rows.append(row)
            todo = grown
        table = np.array(rows, np.int64)
        accept = np.array([_union(ends, subset) for subset in names], np.int64)
        self._minimise(table, accept)

    def _minimise(self, table: np.ndarray, accept: np.ndarray) -> None:
        _, block = np.unique(accept, return_inverse=True)
        while True:
            _, finer = np.unique(np.column_stack((block, block[table])), axis=0, return_inverse=True)
            finer = finer.reshape(-1)
            if finer.max() == block.max():
                break
            block = finer
        some = np.zeros(block.max() + 1, np.int64)
        some[block] = np.arange(len(block))
        order = np.argsort(accept[some] != 0, kind="stable")
        new = np.empty_like(order)
        new[order] = np.arange(len(order))
        small = new[block[table[some[order]]]]
        self.states, self.start = len(order), int(new[block[0]])
        self.accepts = accept[some[order]]
        self.first_accept = int((self.accepts == 0).sum())
        #: Offsets of rows rather than states, so that a step is one addition and one look-up.
        self.table = (small * self.classes).astype(np.int32).reshape(-1)
        self.walk = self.table.tolist()


def _union(ends: dict[int, int], subset) -> int:
    bits = 0
    for s in subset:
        bits |= ends.get(s, 0)
    return bits


class Scanner:
    def __init__(self, rules: tuple[Rule, ...] = BASE_RULES + MORE_RULES):
        self.rules = rules
        self.all = Automaton(rules, anywhere=True)
        self.forward = [Automaton([r], anywhere=False) for r in rules]
        self.back = [Automaton([r], anywhere=False, backward=True) for r in rules]
        self.whole = [re.compile(r.pattern.encode(), re.IGNORECASE * r.any_case) for r in rules]

    def ends(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(document, byte position in it, bits of the rules that end there) wherever some rule ends, from one pass over data."""
        dfa = self.all
        classes, table, limit = dfa.class_of[data], dfa.table, dfa.first_accept * dfa.classes
        length = np.diff(offsets)
        order = np.argsort(-length, kind="stable")
        starts, length = offsets[:-1][order], length[order]
        state = np.full(len(order), dfa.start * dfa.classes, np.int32)
        found, at = [], 0
        alive = len(order)
        while True:
            alive = int(np.searchsorted(-length[:alive], -at, side="left"))  # those longer than at
            if alive <= FEW:
                break
            state = state[:alive]
            state = table[state + classes[starts[:alive] + at]]
            if (state >= limit).any():
                hit = np.flatnonzero(state >= limit)
                found.append((order[hit], np.full(len(hit), at + 1), state[hit]))
            at += 1
        walk = dfa.walk
        for lane in range(alive):
            s, begin = int(state[lane]), starts[lane]
            hits, states = [], []
            for i, c in enumerate(classes[begin + at : begin + length[lane]].tobytes(), at + 1):
                s = walk[s + c]
                if s >= limit:
                    hits.append(i)
                    states.append(s)
            if hits:
                found.append((np.full(len(hits), order[lane]), np.array(hits), np.array(states)))
        if not found:
            return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
        docs, ends, states = (np.concatenate(x) for x in zip(*found, strict=True))
        by = np.lexsort((ends, docs))
        return docs[by], ends[by], dfa.accepts[states[by] // dfa.classes]

    def matches(self, text: bytes, ends: np.ndarray, bits: np.ndarray) -> list[tuple[int, int, int]]:
        """(start, rule, end) in bytes, by start and then rule, given where which rules end."""
        out = []
        for r, (rule, forward, back) in enumerate(zip(self.rules, self.forward, self.back, strict=True)):
            done = 0
            for end in ends[bits >> r & 1 > 0].tolist():
                if end <= done:
                    continue
                start, s = -1, back.start * back.classes
                dead = self._dead(back)
                for i in range(end - 1, done - 1, -1):
                    s = back.walk[s + int(back.class_of[text[i]])]
                    if s == dead:
                        break
                    if s >= back.first_accept * back.classes:
                        start = i
                if start < 0:
                    continue
                last, s, dead = end, forward.start * forward.classes, self._dead(forward)
                for i in range(start, len(text)):
                    s = forward.walk[s + int(forward.class_of[text[i]])]
                    if s == dead:
                        break
                    if s >= forward.first_accept * forward.classes:
                        last = i + 1
                done = last
                if rule.least:
                    group, least = rule.least
                    found = self.whole[r].fullmatch(text[start:last])
                    if not found or len(found[group]) < least:
                        continue
                out.append((start, r, last))
        return sorted(out)

    @staticmethod
    def _dead(dfa: Automaton) -> int:
        if not hasattr(dfa, "dead"):
            dfa.dead = next((s * dfa.classes for s in range(dfa.first_accept) if all(x == s * dfa.classes for x in dfa.walk[s * dfa.classes : (s + 1) * dfa.classes])), -1)
        return dfa.dead

    def scan(self, data: np.ndarray, offsets: np.ndarray) -> dict[int, list[tuple[str, int, int]]]:
        """{document: [(kind, start, end)]} in code points, by start and then rule."""
        docs, ends, bits = self.ends(data, offsets)
        out = {}
        first = np.flatnonzero(np.concatenate(([True], docs[1:] != docs[:-1]))) if len(docs) else []
        for i, at in enumerate(first):
            to = first[i + 1] if i + 1 < len(first) else len(docs)
            d = int(docs[at])
            raw = data[offsets[d] : offsets[d + 1]]
            if found := self.matches(raw.tobytes(), ends[at:to], bits[at:to]):
                heads = np.concatenate(([0], np.cumsum((raw & 0xC0) != 0x80)))
                out[d] = [(self.rules[r].kind, int(heads[a]), int(heads[b])) for a, r, b in found]
        return out


def scan(docs: DataFrame, rules: tuple[Rule, ...] = BASE_RULES + MORE_RULES, text_col: str = "text") -> DataFrame:
    """docs with secrets: array of (kind, start, stop), in place of a column of that name. Map-only; the automata are broadcast."""
    docs = without(docs, "secrets")
    held, at = docs.sparkSession.sparkContext.broadcast(Scanner(rules)), docs.columns.index(text_col)
    kind = pa.list_(pa.struct([("kind", pa.string()), ("start", pa.int32()), ("stop", pa.int32())]))

    def run(batches):
        scanner = held.value
        for whole in batches:
            for batch in slices(whole, at, BATCH_BYTES):
                found = scanner.scan(*utf8_view(batch.column(at)))
                spans = [[{"kind": k, "start": a, "stop": b} for k, a, b in found.get(i, ())] for i in range(batch.num_rows)]
                yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(spans, kind)], [*batch.schema.names, "secrets"])
        release()

    return docs.mapInArrow(run, extended(docs.schema, "secrets array<struct<kind:string,start:int,stop:int>>"))


def redacted(text: str, spans: Iterable[tuple[str, int, int]]) -> str:
    """text with [KIND] for each span; overlapping spans give way to the first one's kind."""
    out, done = [], 0
    for kind, start, stop in spans:
        if start >= done:
            out += [text[done:start], f"[{kind.upper()}]"]
        done = max(done, stop)
    return "".join([*out, text[done:]])


def redact(docs: DataFrame, rules: tuple[Rule, ...] = BASE_RULES + MORE_RULES, text_col: str = "text") -> DataFrame:
    """docs with secrets replaced in the text; other rows and columns as they are."""
    held, at = docs.sparkSession.sparkContext.broadcast(Scanner(rules)), docs.columns.index(text_col)

    def run(batches):
        scanner = held.value
        for whole in batches:
            for batch in slices(whole, at, BATCH_BYTES):
                found = scanner.scan(*utf8_view(batch.column(at)))
                if not found:
                    yield batch
                    continue
                text = batch.column(at).to_pylist()
                for i, spans in found.items():
                    text[i] = redacted(text[i], spans)
                columns = list(batch.columns)
                columns[at] = pa.array(text, batch.column(at).type)
                yield pa.RecordBatch.from_arrays(columns, batch.schema.names)
        release()

    return docs.mapInArrow(run, docs.schema)
