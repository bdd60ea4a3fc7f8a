"""Secret scan with one combined deterministic automaton over bytes.

The rules are regular expressions over bytes.  A Thompson automaton of all rules, free to start at
any byte, is made deterministic by subset construction over byte classes, minimised by partition
refinement, and laid out as one flat transition array whose accepting states come last; a text is
then read once, byte by byte, whatever the number of rules.  Where a rule accepts, the reversed
automaton of that rule finds the leftmost start after the rule's previous match and its forward
automaton the longest end; matches that a rule's length test rejects are dropped, but stay consumed.

Defined results: null text counts as empty; spans are code point offsets, end exclusive; repeated
rows give repeated results; other columns are ignored.  Memory: one text and the arrays.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache
from re import _parser as sre

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Rule:
    kind: str
    pattern: bytes
    least: int = 1
    #: What ``least`` measures: the whole match, or the trailing run of these bytes.
    tail: bytes = b""


_VALUE = rb"A-Za-z0-9+/_.=-"
#: Fixed base rules, in the order in which kinds are listed.
BASE = (
    Rule("assign", rb"""(?i:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?[""" + _VALUE + rb"]+", 8, _VALUE),
    Rule("access", rb"AKIA[A-Z0-9]+", 16),
    Rule("hex", rb"[0-9a-f]{32,}", 32),
)
#: Rules added to the base: public token shapes.
EXTRA = (
    Rule("forge", rb"gh[pousr]_[A-Za-z0-9]+", 40),
    Rule("chat", rb"xox[abprs]-[A-Za-z0-9-]+", 15),
    Rule("jwt", rb"eyJ[A-Za-z0-9_-]+\.eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+", 30),
    Rule("pem", rb"-----BEGIN [A-Z ]*PRIVATE KEY-----", 1),
)
RULES = BASE + EXTRA


class Nfa:
    """States are numbers; ``edges[s]`` has (byte set, target), ``free[s]`` targets without input."""

    def __init__(self) -> None:
        self.edges: list[list[tuple[frozenset[int], int]]] = []
        self.free: list[list[int]] = []

    def state(self) -> int:
        self.edges.append([])
        self.free.append([])
        return len(self.free) - 1

    def add(self, tree, start: int, fold: bool = False) -> int:
        for op, arg in tree:
            name = str(op)
            if name in ("LITERAL", "NOT_LITERAL", "IN", "ANY"):
                start = self._step(start, _bytes_of(name, arg, fold))
            elif name == "SUBPATTERN":
                start = self.add(arg[3], start, fold or bool(arg[1] & 2))
            elif name == "BRANCH":
                end = self.state()
                for branch in arg[1]:
                    first = self.state()
                    self.free[start].append(first)
                    self.free[self.add(branch, first, fold)].append(end)
                start = end
            elif name == "MAX_REPEAT":
                lo, hi, body = arg
                for _ in range(lo):
                    start = self.add(body, start, fold)
                if hi is sre.MAXREPEAT:
                    loop = self.state()
                    self.free[start].append(loop)
                    self.free[self.add(body, loop, fold)].append(loop)
                    start = loop
                else:
                    end = self.state()
                    self.free[start].append(end)
                    for _ in range(hi - lo):
                        start = self.add(body, start, fold)
                        self.free[start].append(end)
                    start = end
            else:
                raise ValueError(f"a rule uses {name}, which the automaton doesn't have")
        return start

    def _step(self, start: int, on: frozenset[int]) -> int:
        end = self.state()
        self.edges[start].append((on, end))
        return end

    def reversed(self) -> Nfa:
        out = Nfa()
        for _ in self.free:
            out.state()
        for s, (edges, free) in enumerate(zip(self.edges, self.free, strict=True)):
            for on, t in edges:
                out.edges[t].append((on, s))
            for t in free:
                out.free[t].append(s)
        return out


def _bytes_of(name: str, arg, fold: bool) -> frozenset[int]:
    if name == "ANY":
        return frozenset(range(256)) - {10}
    if name in ("LITERAL", "NOT_LITERAL"):
        found, negate = {arg}, name == "NOT_LITERAL"
    else:
        found, negate = set(), False
        for op, x in arg:
            if str(op) == "NEGATE":
                negate = True
            elif str(op) == "LITERAL":
                found.add(x)
            elif str(op) == "RANGE":
                found |= set(range(x[0], x[1] + 1))
            else:
                raise ValueError(f"a rule uses {op} in a class")
    if fold:
        found |= {b ^ 32 for b in found if chr(b).isalpha() and b < 128}
    return frozenset(set(range(256)) - found if negate else found)


def determinise(nfa: Nfa, starts: list[int], ends: dict[int, int], anywhere: bool) -> tuple[np.ndarray, np.ndarray]:
    """(table[state, byte], mask of rules accepted by state); state 0 starts.  ends: NFA state -> rule."""
    closure: dict[int, frozenset[int]] = {}

    def close(states) -> frozenset[int]:
        out, todo = set(), list(states)
        while todo:
            s = todo.pop()
            if s not in out:
                out.add(s)
                todo += nfa.free[s]
        return frozenset(out)

    def closed(s: int) -> frozenset[int]:
        if s not in closure:
            closure[s] = close([s])
        return closure[s]

    sets = sorted({on for edges in nfa.edges for on, _ in edges}, key=sorted)
    marks = np.zeros((256, len(sets) or 1), bool)
    for i, on in enumerate(sets):
        marks[list(on), i] = True
    _, first, kind = np.unique(marks, axis=0, return_index=True, return_inverse=True)
    kind = kind.reshape(-1)
    begin = close(starts)
    ids, order, rows = {begin: 0}, [begin], []
    while len(rows) < len(order):
        here, row = order[len(rows)], []
        for b in first:
            nxt = {t for s in here for on, t in nfa.edges[s] if int(b) in on}
            out = frozenset().union(*(closed(t) for t in nxt), begin if anywhere else frozenset())
            if out not in ids:
                ids[out] = len(order)
                order.append(out)
            row.append(ids[out])
        rows.append(row)
    mask = np.array([sum(1 << ends[s] for s in here if s in ends) for here in order], np.int64)
    return np.array(rows, np.int64)[:, kind], mask


def minimise(table: np.ndarray, mask: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Partition refinement: split classes until members agree on the class of every successor."""
    cls = np.unique(mask, return_inverse=True)[1].reshape(-1)
    while True:
        new = np.unique(np.column_stack([cls, cls[table]]), axis=0, return_inverse=True)[1].reshape(-1)
        if new.max() == cls.max():
            break
        cls = new
    n = int(cls.max()) + 1
    rep = np.zeros(n, np.int64)
    rep[cls] = np.arange(len(cls))
    # non-accepting classes first, so that one comparison finds the others
    order = np.argsort(mask[rep] != 0, kind="stable")
    rank = np.empty(n, np.int64)
    rank[order] = np.arange(n)
    out = rank[cls[table[rep[order]]]]
    return np.vstack([out, np.full((1, 256), rank[cls[0]])]), np.append(mask[rep[order]], 0)  # last row: where to start


class Scanner:
    def __init__(self, rules: tuple[Rule, ...] = RULES) -> None:
        self.rules = rules
        nfa, starts, ends, self.forward, self.backward = Nfa(), [], {}, [], []
        for i, rule in enumerate(rules):
            tree = sre.parse(rule.pattern)
            starts.append(nfa.state())
            ends[nfa.add(tree, starts[-1])] = i
            one = Nfa()
            begin = one.state()
            end = one.add(tree, begin)
            self.forward.append(determinise(one, [begin], {end: 0}, False))
            self.backward.append(determinise(one.reversed(), [end], {begin: 0}, False))
        table, mask = minimise(*determinise(nfa, starts, ends, True))
        self.start = int(table[-1, 0])
        self.states = len(table) - 1
        self.accepting = int((mask[:-1] == 0).sum())
        self.table = [tuple(int(x) for x in row) for row in table[:-1]]
        self.kinds = [[i for i in range(len(rules)) if m >> i & 1] for m in mask[:-1].tolist()]
        self.tails = [frozenset(b for b in range(256) if rule.tail and any(b in _bytes_of("IN", t, False) for t in _class(rule.tail))) for rule in rules]

    def _start(self, rule: int, data: bytes, end: int, least: int) -> int:
        table, mask = self.backward[rule]
        s, at, best = 0, end, -1
        dead = self._dead(table, mask)
        while at > least:
            at -= 1
            s = int(table[s, data[at]])
            if s == dead:
                break
            if mask[s]:
                best = at
        return best

    def _end(self, rule: int, data: bytes, start: int) -> int:
        table, mask = self.forward[rule]
        s, at, best = 0, start, -1
        dead = self._dead(table, mask)
        while at < len(data):
            s = int(table[s, data[at]])
            at += 1
            if s == dead:
                break
            if mask[s]:
                best = at
        return best

    @staticmethod
    def _dead(table: np.ndarray, mask: np.ndarray) -> int:
        own = np.flatnonzero((table == np.arange(len(table))[:, None]).all(1) & (mask == 0))
        return int(own[0]) if len(own) else -1

    def scan(self, data: bytes) -> list[tuple[int, int, int]]:
        """(start, rule, end) in bytes, leftmost and longest, non-overlapping per rule."""
        table, accepting, s = self.table, self.accepting, self.start
        last, out = [0] * len(self.rules), []
        for at, b in enumerate(data, 1):
            s = table[s][b]
            if s >= accepting:
                for r in self.kinds[s]:
                    if at > last[r]:
                        start = self._start(r, data, at, last[r])
                        if start < 0:
                            continue
                        end = last[r] = self._end(r, data, start)
                        rule, tail = self.rules[r], end
                        if rule.tail:
                            while tail > start and data[tail - 1] in self.tails[r]:
                                tail -= 1
                            tail = self._after_separator(data, start, tail, end)
                            if end - tail < rule.least:
                                continue
                        elif end - start < rule.least:
                            continue
                        out.append((start, r, end))
        return sorted(out)

    @staticmethod
    def _after_separator(data: bytes, start: int, tail: int, end: int) -> int:
        """Where the value begins if its trailing run of value bytes also covers the separator ``=``."""
        at = start
        while data[at] not in b":=":
            at += 1
        at += 1
        while at < end and data[at] == 32:
            at += 1
        if at < end and data[at] in b"\"'":
            at += 1
        return max(at, tail)


def _class(body: bytes):
    return [arg for op, arg in sre.parse(b"[" + body + b"]") if str(op) == "IN"]


@lru_cache(maxsize=4)
def scanner(rules: tuple[Rule, ...] = RULES) -> Scanner:
    return Scanner(rules)


def spans(text: str, rules: tuple[Rule, ...] = RULES) -> list[tuple[int, int, str]]:
    """(start, end, kind) in code points, by start, then by the kinds' order."""
    data = text.encode("utf-8", "surrogatepass")
    found = scanner(rules).scan(data)
    if not found:
        return []
    if not data.isascii():
        heads = np.cumsum((np.frombuffer(data, np.uint8) & 0xC0) != 0x80)
        point = lambda at: int(heads[at - 1]) if at else 0
        found = [(point(a), r, point(b)) for a, r, b in found]
    return [(a, b, rules[r].kind) for a, r, b in found]


SCHEMA = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string"


def _line(found) -> str:
    return ",".join(f"{kind}:{a}:{b}" for a, b, kind in found)


def scan_documents(docs: DataFrame, rules: tuple[Rule, ...] = RULES, text: str = "text") -> DataFrame:
    """One row per document: counts of the base kinds, digest of the base spans, all spans."""
    base = [r.kind for r in BASE]

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = []
            for i, t in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                found = spans(t.as_py() or "", rules)
                own = [x for x in found if x[2] in base]
                rows.append((i, *(sum(x[2] == k for x in own) for k in base), hashlib.sha256(_line(own).encode()).hexdigest(), _line(found)))
            cols = list(zip(*rows, strict=True)) if rows else [[]] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, [pa.int64()] * 4 + [pa.string()] * 2, strict=True)], names=["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"])

    return docs.select(F.col("doc_id").cast("long"), F.col(text).cast("string").alias("text")).mapInArrow(scan, SCHEMA)
