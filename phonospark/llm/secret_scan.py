"""Secret scans: one combined, minimised automaton over all rules, one pass over the bytes.

Each rule is a byte regular expression. It is compiled to an ordered NFA and made deterministic with leftmost-first
priorities (a match in progress hides later starts; when it ends the search restarts on the same byte). The product
of all rules' automata is minimised and stored as one transition array over byte classes. Many lanes of text step
through that array together: documents are cut only behind bytes that send every state back to the root, so the cut
cannot change a state.

Edge cases: null and empty text give no spans (sha256 of the empty string); repeated rows are each scanned; columns
other than the named id and text are ignored. Offsets are code points, end exclusive.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import flat, ranges, sha_hex, slices, table

LANE = 2048


@dataclass(frozen=True)
class Rule:
    """kind, pattern; a match counts with min_chars bytes in all and min_tail bytes in its closing loop."""

    kind: str
    pattern: str
    min_chars: int = 0
    min_tail: int = 1


#: The three base kinds as the contract states them, then the kinds this operator adds.
BASE_KINDS = ("assign", "access", "hex")
RULES = (
    Rule("assign", r"""((?i:password|passwd|secret|token|api_?key))["']?\x20*[:=]\x20*["']?[A-Za-z0-9+/_.=-]+""", min_tail=12),
    Rule("access", r"AKIA[A-Z0-9]+", min_chars=18),
    Rule("hex", r"[0-9a-f]+", min_chars=16, min_tail=16),
    Rule("hosting", r"gh[opsru]_[A-Za-z0-9]+", min_chars=36),
    Rule("chat", r"xox[abprs]-[A-Za-z0-9-]+", min_chars=20),
    Rule("pem", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
)


class _Nfa:
    """Ordered NFA: node -> ('byte', set, next) | ('split', first, second) | ('match',)."""

    def __init__(self, pattern: str):
        self.p, self.i, self.fold, self.nodes = pattern, 0, False, []
        frag = self._alt()
        if self.i != len(pattern):
            raise ValueError(f"cannot read rule at {self.i}: {pattern}")
        self.start = frag(self._node(("match",)))

    def _node(self, x) -> int:
        self.nodes.append(x)
        return len(self.nodes) - 1

    # A fragment is a function: next node -> entry node.
    def _alt(self):
        parts = [self._seq()]
        while self.i < len(self.p) and self.p[self.i] == "|":
            self.i += 1
            parts.append(self._seq())

        def build(nxt):
            entries = [f(nxt) for f in parts]
            out = entries[-1]
            for e in reversed(entries[:-1]):
                out = self._node(("split", e, out))
            return out

        return build

    def _seq(self):
        parts = []
        while self.i < len(self.p) and self.p[self.i] not in "|)":
            parts.append(self._repeat(self._atom()))

        def build(nxt):
            for f in reversed(parts):
                nxt = f(nxt)
            return nxt

        return build

    def _repeat(self, atom):
        while self.i < len(self.p) and self.p[self.i] in "?*+":
            sign, inner = self.p[self.i], atom
            self.i += 1
            if sign == "?":
                atom = lambda nxt, g=inner: self._node(("split", g(nxt), nxt))
            else:

                def atom(nxt, g=inner, plus=sign == "+"):
                    hub = self._node(None)
                    body = g(hub)
                    self.nodes[hub] = ("split", body, nxt)
                    return body if plus else hub

        return atom

    def _atom(self):
        c = self.p[self.i]
        if c == "(":
            self.i += 1
            was = self.fold
            if self.p.startswith("?i:", self.i):
                self.fold, self.i = True, self.i + 3
            inner = self._alt()
            self.fold = was
            if self.i >= len(self.p) or self.p[self.i] != ")":
                raise ValueError("open group")
            self.i += 1
            return inner
        got = self._class() if c == "[" else frozenset([self._char()])
        if self.fold:
            got = frozenset(ord(f(chr(b))) if b < 128 else b for b in got for f in (str.lower, str.upper))
        return lambda nxt, s=got: self._node(("byte", s, nxt))

    def _char(self) -> int:
        c = self.p[self.i]
        if c == "\\":
            if self.p[self.i + 1] == "x":
                self.i += 4
                return int(self.p[self.i - 2 : self.i], 16)
            self.i += 2
            return ord(self.p[self.i - 1])
        if ord(c) > 127:
            raise ValueError("rules are over ASCII bytes")
        self.i += 1
        return ord(c)

    def _class(self) -> frozenset:
        self.i += 1
        negate = self.p[self.i] == "^"
        self.i += negate
        got: set[int] = set()
        while self.p[self.i] != "]":
            low = self._char()
            if self.p[self.i] == "-" and self.p[self.i + 1] != "]":
                self.i += 1
                got |= set(range(low, self._char() + 1))
            else:
                got.add(low)
        self.i += 1
        return frozenset(range(256)) - got if negate else frozenset(got)

    def closure(self, entry: int) -> list[int]:
        out, stack, seen = [], [entry], set()
        while stack:
            n = stack.pop()
            if n in seen:
                continue
            seen.add(n)
            x = self.nodes[n]
            if x[0] == "split":
                stack += [x[2], x[1]]
            else:
                out.append(n)
        return out


class _Search:
    """Leftmost-first deterministic search of one rule; states are ordered lists of NFA nodes."""

    def __init__(self, rule: Rule):
        self.nfa = _Nfa(rule.pattern)
        self.root = self._cut(self.nfa.closure(self.nfa.start))
        if self.accepts(self.root):
            raise ValueError(f"{rule.kind}: a rule must not match the empty string")

    def accepts(self, state: tuple) -> bool:
        return bool(state) and self.nfa.nodes[state[-1]][0] == "match"

    def _cut(self, nodes: list[int]) -> tuple:
        for i, n in enumerate(nodes):
            if self.nfa.nodes[n][0] == "match":
                return tuple(nodes[: i + 1])
        return tuple(nodes)

    def _move(self, state: tuple, byte: int) -> list[int]:
        out: list[int] = []
        for n in state:
            x = self.nfa.nodes[n]
            if x[0] == "byte" and byte in x[1]:
                out += [m for m in self.nfa.closure(x[2]) if m not in out]
        return out

    def step(self, state: tuple, byte: int) -> tuple:
        """The pattern's own threads, then a new start unless a match is under way."""
        if self.accepts(state):
            going = self._cut(self._move(state, byte))
            if going:
                if not self.accepts(going):
                    raise ValueError("a rule must stay matched once it has matched")
                return going
            state = self.root
        moved = self._move(state, byte)
        return self._cut(moved + [n for n in self.root if n not in moved])


class Automaton:
    """Transition array over byte classes, output mask by state; see module text."""

    def __init__(self, rules: tuple[Rule, ...] = RULES):
        self.rules = tuple(rules)
        searches = [_Search(r) for r in rules]
        sets = {x[1] for s in searches for x in s.nfa.nodes if x[0] == "byte"}
        kinds: dict[tuple, int] = {}
        self.classes = np.array([kinds.setdefault(tuple(b in s for s in sets), len(kinds)) for b in range(256)], np.uint8)
        sample = [int(np.flatnonzero(self.classes == c)[0]) for c in range(len(kinds))]
        root = tuple(s.root for s in searches)
        ids, rows, todo = {root: 0}, [], [root]
        memo: dict = {}
        for state in todo:
            row = []
            for b in sample:
                parts = []
                for k, s in enumerate(searches):
                    key = (k, state[k], b)
                    if key not in memo:
                        memo[key] = s.step(state[k], b)
                    parts.append(memo[key])
                nxt = tuple(parts)
                if nxt not in ids:
                    ids[nxt] = len(ids)
                    todo.append(nxt)
                row.append(ids[nxt])
            rows.append(row)
        outs = np.array([sum(s.accepts(p) << k for k, (s, p) in enumerate(zip(searches, st, strict=True))) for st in todo], np.uint32)
        self.raw_states = len(rows)
        self.table, self.out = _minimised(np.array(rows, np.int64), outs)
        #: Bytes after which every state is the root.
        self.sync = np.array([(self.table[:, self.classes[b]] == 0).all() for b in range(256)])
        self.reverse = [_Reverse(s.nfa) for s in searches]

    def states(self, data: np.ndarray, off: np.ndarray) -> np.ndarray:
        """The state behind every byte; each document starts at the root."""
        n, width = len(data), self.table.shape[1]
        out = np.zeros(n, np.uint16)
        if not n:
            return out
        sync = np.flatnonzero(self.sync[data]) + 1
        marks = np.arange(LANE, n, LANE)
        at = np.searchsorted(sync, marks)
        cuts = sync[at[at < len(sync)]]
        lanes = np.unique(np.concatenate([off[:-1], cuts]))
        lanes = lanes[lanes < n]
        length = np.diff(np.append(lanes, n))
        order = np.argsort(-length, kind="stable")
        lanes, length = lanes[order], length[order]
        cls = self.classes[data]
        flat_table = self.table.ravel().astype(np.int32) * width
        state = np.zeros(len(lanes), np.int32)
        live = len(lanes) - np.searchsorted(length[::-1], np.arange(1, int(length[0]) + 1), side="left")
        back = np.zeros(n, np.int32)
        for t in range(int(length[0])):
            m = live[t]
            pos = lanes[:m] + t
            state[:m] = flat_table[state[:m] + cls[pos]]
            back[pos] = state[:m]
        return (back // width).astype(np.uint16)

    def spans(self, data: np.ndarray, off: np.ndarray) -> list[tuple[int, int, int]]:
        """(rule, start byte, end byte) of the kept matches in a buffer of documents."""
        mask = self.out[self.states(data, off)]
        fresh = np.zeros(len(data) + 1, bool)
        fresh[off] = True
        found = []
        for k, rule in enumerate(self.rules):
            on = np.zeros(len(data) + 2, bool)
            on[1:-1] = (mask >> np.uint32(k)) & np.uint32(1)
            begin = np.flatnonzero(on[1:-1] & (~on[:-2] | fresh[:-1]))
            if not len(begin):
                continue
            end = np.flatnonzero(on[1:-1] & (~on[2:] | fresh[1:])) + 1
            need = max(rule.min_tail, 1)
            long = end - begin >= need
            doc = np.searchsorted(off, begin[long], side="right") - 1
            #: A match may not reach back into the one before it, kept or not.
            floor = np.maximum(np.concatenate([[0], end[:-1]])[long], off[doc])
            for b, e, low in zip(begin[long].tolist(), end[long].tolist(), floor.tolist(), strict=True):
                s = self.reverse[k].start(data, low, b)
                if e - s >= rule.min_chars:
                    found.append((k, s, e))
        return found


class _Reverse:
    """Backward walk of one rule: the farthest start from which the rule first accepts on a given byte."""

    def __init__(self, nfa: _Nfa):
        self.begin = set(nfa.closure(nfa.start))
        self.last = {i for i, x in enumerate(nfa.nodes) if x[0] == "byte" and any(nfa.nodes[m][0] == "match" for m in nfa.closure(x[2]))}
        self.sets = {i: x[1] for i, x in enumerate(nfa.nodes) if x[0] == "byte"}
        self.before: dict[int, set[int]] = {i: set() for i in self.sets}
        for i, x in enumerate(nfa.nodes):
            if x[0] == "byte":
                for m in nfa.closure(x[2]):
                    if m in self.before:
                        self.before[m].add(i)

    def start(self, data: np.ndarray, low: int, at: int) -> int:
        best, live = at, self.last
        for p in range(at, low - 1, -1):
            b = int(data[p])
            live = {n for n in live if b in self.sets[n]}
            if not live:
                break
            if live & self.begin:
                best = p
            live = set().union(*(self.before[n] for n in live))
        return best


def _minimised(rows: np.ndarray, outs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Partition refinement; state 0 stays the root."""
    _, block = np.unique(outs, return_inverse=True)
    count = 0
    while True:
        _, new = np.unique(np.column_stack([block, block[rows]]), axis=0, return_inverse=True)
        new = new.ravel()
        if new.max() + 1 == count:
            break
        block, count = new, int(new.max()) + 1
    rename, order = {}, []
    for s, b in enumerate(block.tolist()):
        if b not in rename:
            rename[b] = len(rename)
            order.append(s)
    block = np.array([rename[b] for b in block.tolist()])
    return block[rows[order]], outs[order]


def scan_batch(auto: Automaton, texts) -> tuple[list[list[tuple[int, int, int]]], np.ndarray]:
    """Spans of every document as (rule, start, end) in code points, by start, then rule."""
    data, off = flat(texts)
    heads = np.concatenate([[0], np.cumsum((data & 0xC0) != 0x80)])
    out: list[list[tuple[int, int, int]]] = [[] for _ in range(len(off) - 1)]
    for k, s, e in auto.spans(data, off):
        d = int(np.searchsorted(off, s, side="right")) - 1
        base = heads[off[d]]
        out[d].append((k, int(heads[s] - base), int(heads[e] - base)))
    for spans in out:
        spans.sort(key=lambda x: (x[1], x[0]))
    return out, off


def scan(docs: DataFrame, rules: tuple[Rule, ...] = RULES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document and kept span: id, kind, start, end (code points)."""

    def run(batches):
        auto = Automaton(rules)
        for b in slices(batches, "text"):
            found, _ = scan_batch(auto, b.column("text"))
            take = [(i, *x) for i, spans in enumerate(found) for x in spans]
            yield pa.RecordBatch.from_arrays(
                [b.column("id").take(pa.array([x[0] for x in take], pa.int64())), pa.array([rules[x[1]].kind for x in take], pa.string()), pa.array([x[2] for x in take], pa.int64()), pa.array([x[3] for x in take], pa.int64())],
                ["id", "kind", "start", "end"],
            )

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, kind string, start long, end long").withColumnRenamed("id", id_col)


def scan_report(docs: DataFrame, rules: tuple[Rule, ...] = RULES) -> DataFrame:
    """The digest by document that the query returns."""

    def run(batches):
        auto = Automaton(rules)
        kinds = [r.kind for r in rules]
        base = [kinds.index(k) for k in BASE_KINDS]
        for b in slices(batches, "text"):
            found, _ = scan_batch(auto, b.column("text"))
            cols: list[list] = [[] for _ in range(5)]
            for spans in found:
                for c, k in zip(cols, base, strict=False):
                    c.append(sum(x[0] == k for x in spans))
                said = [(k, f"{kinds[k]}:{s}:{e}") for k, s, e in spans]
                cols[3].append(sha_hex(",".join(t for k, t in said if k in base).encode()))
                cols[4].append(",".join(t for _, t in said))
            yield pa.RecordBatch.from_arrays(
                [b.column("doc_id"), *(pa.array(c, pa.int64()) for c in cols[:3]), pa.array(cols[3], pa.string()), pa.array(cols[4], pa.string())],
                ["doc_id", "n_assign", "n_access", "n_hex", "base_sha256", "spans"],
            )

    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text"))
    return rows.mapInArrow(run, "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string")


def redact(docs: DataFrame, rules: tuple[Rule, ...] = RULES, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The same rows and columns with every secret span replaced by <kind>; overlapping spans merge into the first."""
    names = docs.columns

    def run(batches):
        auto = Automaton(rules)
        for b in slices(batches, text_col):
            found, _ = scan_batch(auto, b.column(text_col))
            texts = b.column(text_col).to_pylist()
            for i, spans in enumerate(found):
                if not spans:
                    continue
                t, out, at = texts[i], [], 0
                for k, s, e in spans:
                    if s >= at:
                        out += [t[at:s], f"<{rules[k].kind}>"]
                        at = e
                    else:
                        at = max(at, e)
                texts[i] = "".join(out) + t[at:]
            arrays = [pa.array(texts, pa.string()) if n == text_col else b.column(n) for n in names]
            yield pa.RecordBatch.from_arrays(arrays, names)

    return docs.mapInArrow(run, docs.schema)


def op8_secret_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_report(table(spark, sf_dir, "documents"))
