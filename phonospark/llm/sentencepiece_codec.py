"""SentencePiece encoding and decoding by suffix-array matching.

A batch's text is cut into segments that no merge can cross (before a run of marks, around characters without a
piece); the distinct segments are concatenated and indexed by a suffix array over code points. Every piece is found in
it by binary search; its occurrences become edges (start, piece). The edges are sorted by position and relaxed in that
order: the segmentation that pair merging gives for a prefix ends in exactly one piece, so an edge is taken iff
its piece may stand behind the piece that the prefix before it ends in. Whether two pieces may stand side by side is read
off by undoing merges from the latest to the earliest and looking for one that would have joined them first.

Results equal the library's own encoding (tested). Models: BPE type with byte fallback, identity normaliser, with a
dummy prefix. Edge cases: null and empty text give no ids; characters without a piece become byte pieces; U+2581 in a
text decodes as a space, as in the library (round_trip is then false); segments of any length are read whole; repeated
rows are each encoded; other columns are ignored.
"""

from __future__ import annotations

import re
from array import array
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ranges, slices, table
from .token_count import MARK, PIECE_MODEL

#: Text bytes indexed together; it bounds a worker's memory.
BATCH_BYTES = 5 << 18
MEMO_BITS = 20


@dataclass(frozen=True)
class Model:
    """What the codec needs of a model file: pieces, scores, kinds (1 ordinary, 6 byte, 0 other), unknown id, prefix."""

    pieces: tuple[str, ...]
    scores: tuple[float, ...]
    kinds: tuple[int, ...]
    unknown: int
    dummy_prefix: bool = True

    @staticmethod
    def load(path: str = PIECE_MODEL) -> Model:
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        n = sp.get_piece_size()
        kinds = tuple(6 if sp.is_byte(i) else 0 if sp.is_control(i) or sp.is_unknown(i) or sp.is_unused(i) else 1 for i in range(n))
        prefix = not sp.encode("a", out_type=str)[0].startswith("a")
        return Model(tuple(sp.id_to_piece(i) for i in range(n)), tuple(sp.get_score(i) for i in range(n)), kinds, sp.unk_id(), prefix)


class Codec:
    def __init__(self, m: Model):
        self.m = m
        self.byte = {}
        for i, k in enumerate(m.kinds):
            if k == 6:
                self.byte[int(m.pieces[i][1:-1], 16)] = i
        ordinary = [i for i, k in enumerate(m.kinds) if k == 1]
        marks = {m.pieces[i]: i for i in ordinary if set(m.pieces[i]) == {MARK}}
        #: Runs of marks merge last and from the left, so their pieces are the longest first.
        self.run = {len(p): i for p, i in marks.items()}
        self.longest_run = max(self.run, default=0)
        if 1 not in self.run or any(MARK in m.pieces[i].lstrip(MARK) or m.pieces[i].startswith(MARK * 2) and i not in marks.values() for i in ordinary):
            raise ValueError("this codec needs a piece for the mark and none with a mark behind another character")
        if any(self.marks(n) != self._merged_marks(n) for n in range(1, 3 * self.longest_run)):
            raise ValueError("runs of marks do not merge into the longest pieces first")
        self.ids = np.array([i for i in ordinary if len(m.pieces[i]) == 1 or m.pieces[i] not in marks], np.int64)
        self.id_of = {m.pieces[i]: i for i in self.ids.tolist()}
        chars = sorted({c for p in self.id_of for c in p})
        self.known = set(self.id_of) & set(chars)
        cls = "".join(re.escape(c) for c in sorted(self.known - {MARK}))
        self.cut = re.compile(f"{MARK}*[{cls}]+|{MARK}+|.", re.S)
        # Merge order: atoms first, then by falling score.
        n = len(m.pieces)
        self.rank = np.full(n, np.iinfo(np.int64).max, np.int64)
        for r, i in enumerate(sorted(self.ids.tolist(), key=lambda i: (len(m.pieces[i]) > 1, -m.scores[i], i))):
            self.rank[i] = r
        self._splits()
        self.key = np.full(1 << MEMO_BITS, -1, np.int64)
        self.may = np.zeros(1 << MEMO_BITS, bool)
        raw = [m.pieces[i].replace(MARK, " ").encode() if k == 1 else bytes([int(m.pieces[i][1:-1], 16)]) if k == 6 else b"" for i, k in enumerate(m.kinds)]
        self.raw = raw

    def _splits(self) -> None:
        """left/right: the parts that a piece's last merge joined, -1 for single characters; joined: pair -> piece."""
        n = len(self.m.pieces)
        self.left, self.right = np.full(n, -1, np.int64), np.full(n, -1, np.int64)
        pairs = []
        usable = []
        for i in self.ids.tolist():
            p = self.m.pieces[i]
            if len(p) == 1:
                usable.append(i)
                continue
            options = [(a, b) for k in range(1, len(p)) if (a := self.id_of.get(p[:k])) is not None and (b := self.id_of.get(p[k:])) is not None]
            pairs += [(a, b, i) for a, b in options]
            last = self._last(p)
            if last:
                usable.append(i)
                self.left[i], self.right[i] = last
        self.usable = np.array(sorted(usable), np.int64)
        #: Characters of the usable pieces, padded with 0.
        self.chars = np.zeros((len(usable), max((len(self.m.pieces[i]) for i in usable), default=1)), np.uint32)
        for k, i in enumerate(self.usable.tolist()):
            self.chars[k, : len(self.m.pieces[i])] = [ord(c) for c in self.m.pieces[i]]
        pairs.sort()
        self.width = n
        self.pair_key = np.array([a * n + b for a, b, _ in pairs], np.int64)
        self.pair_id = np.array([c for _, _, c in pairs], np.int64)

    def _last(self, p: str) -> tuple[int, int] | None:
        if any(c not in self.known for c in p):
            return None
        parts, pair = list(p), None
        while len(parts) > 1:
            best = min(((self.rank[j], k) for k in range(len(parts) - 1) if (j := self.id_of.get(parts[k] + parts[k + 1])) is not None), default=None)
            if best is None:
                return None
            k = best[1]
            pair = (self.id_of[parts[k]], self.id_of[parts[k + 1]])
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        return pair

    def _neighbours(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """Whether piece b may follow piece a, for arrays of pairs."""
        a, b = a.copy(), b.copy()
        ok = np.ones(len(a), bool)
        live = np.arange(len(a))
        top = np.iinfo(np.int64).max
        limit = np.full(len(a), top, np.int64)  # a crossing merge ranked below this would have come first
        while len(live):
            x, y = a[live], b[live]
            at = np.searchsorted(self.pair_key, x * self.width + y)
            at[at == len(self.pair_key)] = 0
            hit = self.pair_key[at] == x * self.width + y if len(self.pair_key) else np.zeros(len(x), bool)
            clash = hit & (self.rank[self.pair_id[at]] < limit[live]) if len(self.pair_key) else hit
            ok[live[clash]] = False
            live = live[~clash]
            if not len(live):
                break
            x, y = a[live], b[live]
            rx = np.where(self.left[x] >= 0, self.rank[x], -1)
            ry = np.where(self.left[y] >= 0, self.rank[y], -1)
            done = (rx < 0) & (ry < 0)
            # The later merge is undone first; of equal ones the right-hand one came later.
            undo_left = rx > ry
            lx, ly = live[undo_left & ~done], live[~undo_left & ~done]
            limit[lx] = self.rank[a[lx]]
            a[lx] = self.right[a[lx]]
            limit[ly] = self.rank[b[ly]] + 1
            b[ly] = self.left[b[ly]]
            live = live[~done]
        return ok

    def neighbours(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        """The same through a direct-mapped memo of fixed size."""
        pair = a.astype(np.int64) * self.width + b
        slot = ((pair.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - MEMO_BITS)).astype(np.int64)
        known = self.key[slot] == pair
        out = self.may[slot]
        miss = np.flatnonzero(~known)
        if len(miss):
            uniq, back = np.unique(pair[miss], return_inverse=True)
            got = self._neighbours(uniq // self.width, uniq % self.width)
            out[miss] = got[back]
            self.key[slot[miss]] = pair[miss]
            self.may[slot[miss]] = out[miss]
        return out

    def encode_words(self, words: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, offsets) of distinct segments of known characters."""
        if not words:
            return np.zeros(0, np.int64), np.zeros(1, np.int64)
        size = np.array([len(w) for w in words], np.int64)
        begin = np.zeros(len(words) + 1, np.int64)
        np.cumsum(size + 1, out=begin[1:])
        text = np.frombuffer("\0".join([*words, ""]).encode("utf-32-le"), np.uint32)
        alphabet, sym = np.unique(text, return_inverse=True)
        sym = sym.astype(np.int64)
        start, piece = self._edges(sym, alphabet)
        return self._relax(begin[:-1], size, start, piece)

    def _edges(self, sym: np.ndarray, alphabet: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """All occurrences of pieces: suffix array, then binary search of every piece."""
        at = np.minimum(np.searchsorted(alphabet, self.chars), len(alphabet) - 1)
        there = (alphabet[at] == self.chars) | (self.chars == 0)
        rows = np.flatnonzero(there.all(axis=1))
        wanted = np.where(self.chars[rows] == 0, -1, at[rows])
        longest = self.chars.shape[1]
        order = suffix_array(sym, longest).astype(np.int32)
        low, high = np.zeros(len(rows), np.int64), np.full(len(rows), len(order), np.int64)
        padded = np.concatenate([sym, np.full(longest, -1, np.int64)])
        for d in range(longest):
            on = np.flatnonzero(wanted[:, d] >= 0)
            if not len(on):
                break
            c = wanted[on, d]
            low[on], high[on] = _bound(padded, order, d, c, low[on], high[on], False), _bound(padded, order, d, c, low[on], high[on], True)
        count = high - low
        start = order[ranges(low, count)]
        return start, np.repeat(self.usable[rows].astype(np.int32), count)

    def _relax(self, begin: np.ndarray, size: np.ndarray, start: np.ndarray, piece: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Edges sorted by position in their segment; all segments are relaxed side by side."""
        n = int(begin[-1] + size[-1] + 1)
        depth = (start - np.repeat(begin, size + 1)[start]).astype(np.int32)
        by = np.argsort(depth)
        start, piece, depth = start[by], piece[by], depth[by]
        del by
        length = self.length[piece].astype(np.int32)
        last = np.full(n + 1, -1, np.int64)  # the piece that the prefix up to here ends in
        bounds = np.searchsorted(depth, np.arange(int(depth[-1]) + 2)) if len(depth) else np.zeros(1, np.int64)
        for d in range(len(bounds) - 1):
            s, e = bounds[d], bounds[d + 1]
            if s == e:
                continue
            at, p = start[s:e], piece[s:e]
            if d:
                before = last[at]
                on = before >= 0
                at, p, before = at[on], p[on], before[on]
                end = at + length[s:e][on]
                good = self.neighbours(before, p)
                last[end[good]] = p[good]
            else:
                last[at + length[s:e]] = p
        # Walk back from every segment's end.
        where = begin + size
        taken = []
        live = np.flatnonzero(size > 0)
        while len(live):
            p = last[where[live]]
            if (p < 0).any():
                raise AssertionError("a segment has no path")
            taken.append((live, p))
            where[live] -= self.length[p]
            live = live[where[live] > begin[live]]
        if not taken:
            return np.zeros(0, np.int64), np.zeros(len(begin) + 1, np.int64)
        seg = np.concatenate([t[0] for t in taken])
        ids = np.concatenate([t[1] for t in taken])
        step = np.repeat(np.arange(len(taken)), [len(t[0]) for t in taken])
        by = np.lexsort((-step, seg))
        off = np.zeros(len(begin) + 1, np.int64)
        np.cumsum(np.bincount(seg, minlength=len(begin)), out=off[1:])
        return ids[by], off

    @property
    def length(self) -> np.ndarray:
        if not hasattr(self, "_length"):
            self._length = np.array([len(p) for p in self.m.pieces], np.int64)
        return self._length

    def marks(self, n: int) -> list[int]:
        """Pieces of a run of n marks."""
        out, size = [], self.longest_run
        while n:
            size = min(size, n)
            while size not in self.run:
                size -= 1
            out += [self.run[size]] * (n // size)
            n %= size
        return out

    def _merged_marks(self, n: int) -> list[int]:
        """The same by merging equal-ranked pairs from the left."""
        parts = [1] * n
        while (k := next((k for k in range(len(parts) - 1) if parts[k] + parts[k + 1] in self.run), None)) is not None:
            parts[k : k + 2] = [parts[k] + parts[k + 1]]
        return [self.run[x] for x in parts]

    def encode(self, texts: list[str | None]) -> tuple[np.ndarray, np.ndarray]:
        """(ids, offsets) of texts."""
        seen: dict[str, int] = {}
        flow, counts = array("i"), []
        for t in texts:
            parts = self.cut.findall((MARK if self.m.dummy_prefix else "") + t.replace(" ", MARK)) if t else ()
            flow.extend([seen.setdefault(p, len(seen)) for p in parts])
            counts.append(len(parts))
        segments = list(seen)
        extra, words, kind = [], [], []
        for s in segments:
            core = s.lstrip(MARK)
            led = len(s) - len(core)
            if not core:
                kind.append(0)
                extra.append(led)
                words.append("")
            elif core in self.known or len(core) > 1 or core in self.id_of:
                kind.append(1)
                extra.append(max(0, led - 1))
                words.append((MARK if led else "") + core)
            else:
                kind.append(2)
                extra.append(0)
                words.append(core)
        live = [i for i, k in enumerate(kind) if k == 1]
        uniq: dict[str, int] = {}
        where = [uniq.setdefault(words[i], len(uniq)) for i in live]
        ids, off = self.encode_words(list(uniq))
        mark = self.run.get(1, -1)
        #: Segments that need marks or bytes get their own lists; the others share the encoder's array.
        tail: list[int] = []
        seg_start, seg_count = np.zeros(len(segments), np.int64), np.zeros(len(segments), np.int64)
        w = np.array(where, np.int64)
        seg_start[live], seg_count[live] = off[w], off[w + 1] - off[w]
        for i, k in enumerate(kind):
            if k == 1 and not extra[i]:
                continue
            if k == 1:
                got = ids[seg_start[i] : seg_start[i] + seg_count[i]].tolist()
                got = self.marks(extra[i] + 1) + got[1:] if got[0] == mark else self.marks(extra[i]) + got
            elif k == 0:
                got = self.marks(extra[i])
            else:
                raw = words[i].encode("utf-8", "surrogatepass")
                got = [self.byte[b] for b in raw] if self.byte else [self.m.unknown]
            seg_start[i], seg_count[i] = len(ids) + len(tail), len(got)
            tail += got
        pool = np.concatenate([ids, np.array(tail, np.int64)])
        f = np.frombuffer(flow, np.int32) if len(flow) else np.zeros(0, np.int32)
        out = pool[ranges(seg_start[f], seg_count[f])] if len(f) else np.zeros(0, np.int64)
        per_flow = np.concatenate([[0], np.cumsum(seg_count[f])]) if len(f) else np.zeros(1, np.int64)
        doc = np.zeros(len(texts) + 1, np.int64)
        np.cumsum(counts, out=doc[1:])
        return out.astype(np.int32), per_flow[doc]

    def decode(self, ids: list[int]) -> str:
        raw = b"".join(map(self.raw.__getitem__, ids)).decode("utf-8", "replace")
        return raw[1:] if self.m.dummy_prefix and raw.startswith(" ") else raw


def suffix_array(sym: np.ndarray, depth: int) -> np.ndarray:
    """Positions ordered by their first `depth` symbols at least, by prefix doubling."""
    n = len(sym)
    rank, width = sym.astype(np.int64) + 1, 1
    if n == 0:
        return np.zeros(0, np.int64)
    while True:
        second = np.zeros(n, np.int64)
        second[: n - width] = rank[width:] if width < n else rank[:0]
        key = rank * (int(rank.max()) + 1) + second
        order = np.argsort(key)
        width *= 2
        if width >= depth:
            return order
        k = key[order]
        rank = np.empty(n, np.int64)
        rank[order] = np.cumsum(np.concatenate([[1], k[1:] != k[:-1]]))


def _bound(sym: np.ndarray, order: np.ndarray, d: int, c: np.ndarray, low: np.ndarray, high: np.ndarray, after: bool) -> np.ndarray:
    """First index in [low, high) whose suffix has, at depth d, a symbol >= c (> c if after)."""
    low, high = low.copy(), high.copy()
    while True:
        on = np.flatnonzero(low < high)
        if not len(on):
            return low
        mid = (low[on] + high[on]) // 2
        s = sym[order[mid] + d]
        down = s > c[on] if after else s >= c[on]
        high[on[down]] = mid[down]
        low[on[~down]] = mid[~down] + 1


_CODECS: dict[int, Codec] = {}


def codec_of(m: Model) -> Codec:
    """One codec per worker and model; only the latest is kept."""
    key = hash(m)
    if key not in _CODECS:
        _CODECS.clear()
        _CODECS[key] = Codec(m)
    return _CODECS[key]


def encode(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text", check: bool = True, keep: list[str] | None = None) -> DataFrame:
    """id, n_tokens, token_ids, round_trip (decoding gives the text back; null when not checked), and the columns in keep."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    keep = keep or []

    def run(batches):
        codec = codec_of(shared.value)
        for b in slices(batches, text_col, BATCH_BYTES):
            texts = b.column(text_col).to_pylist()
            ids, off = codec.encode(texts)
            back = [None] * len(texts)
            if check:
                o = off.tolist()
                back = [codec.decode(ids[o[i] : o[i + 1]].tolist()) == (t or "") for i, t in enumerate(texts)]
            lists = pa.ListArray.from_arrays(pa.array(off.astype(np.int32)), pa.array(ids))
            yield pa.RecordBatch.from_arrays([b.column(c) for c in [id_col, *keep]] + [pa.array(np.diff(off)), lists, pa.array(back, pa.bool_())], [id_col, *keep, "n_tokens", "token_ids", "round_trip"])

    cols = list(dict.fromkeys([id_col, *keep, text_col]))
    rows = docs.select(*cols)
    head = ", ".join(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in [id_col, *keep])
    return rows.mapInArrow(run, f"{head}, n_tokens long, token_ids array<int>, round_trip boolean")


def decode(encoded: DataFrame, model: Model, id_col: str = "doc_id", ids_col: str = "token_ids") -> DataFrame:
    """id and the decoded text."""
    shared = encoded.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        codec = codec_of(shared.value)
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([codec.decode(x or []) for x in b.column(1).to_pylist()], pa.string())], ["id", "text"])

    return encoded.select(F.col(id_col).cast("long").alias("id"), F.col(ids_col)).mapInArrow(run, "id long, text string").withColumnRenamed("id", id_col)


def op2_sentencepiece(spark: SparkSession, sf_dir: str, model: str = PIECE_MODEL) -> DataFrame:
    return encode(table(spark, sf_dir, "documents"), Model.load(model))
