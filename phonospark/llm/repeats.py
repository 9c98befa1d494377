"""Windows of units (bytes or words) that also start in a document with a smaller id, over all documents.

The plan, for windows of L units:

1. Documents are dealt to groups by a hash of their id, compressed. Everything below works on whole groups.
2. Every window is owned by its least k-unit gram (its anchor); equal windows have equal anchors. A group sends its
   distinct anchors, once each, to buckets by hash; a bucket answers with the anchors that two documents share.
3. For these, a group sends the runs of windows that an anchor owns, as fragments: distinct contents only, with the
   least id that has them. So a passage in a third of all documents leaves each group once.
4. A bucket resolves its fragments: the operator's own method finds equal windows and the least id of each class.
5. The groups get these ids back and mark a window as covered where its document's id is larger.

No step gathers the occurrences of one passage in one place, and every table between steps is proportional to the
number of distinct anchors. A group and a bucket exchange one row a step; both grow with the root of the input, so that
these rows stay in proportion to it, and a bucket is resolved in parts of one size. Documents without an id never cover
others and are never covered.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import BYTE_CODES, NULL_ID, Prefix, flat, gram_hash, mixed, ranges, sliding_min

#: Text bytes in a group and in a part of a bucket, about; they bound the memory of a task, not what is found.
GROUP_BYTES = 1 << 20
BUCKET_BYTES = 4 << 20
#: Text bytes of each row that a group and a bucket exchange, about; and how often a group or bucket may be as large.
ROW_BYTES = 24 << 10
GROWTH = 8
#: Windows looked at together.
CHUNK = 1 << 18


class Bytes:
    """Every byte is a unit."""

    def read(self, bodies: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        """(buffer, unit starts, unit ends, first unit of every document and one past the last)."""
        off = np.zeros(len(bodies) + 1, np.int64)
        np.cumsum([len(b) for b in bodies], out=off[1:])
        at = np.arange(off[-1] + 1)
        return np.frombuffer(b"".join(bodies), np.uint8), at[:-1], at[1:], off

    def codes(self, buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        return BYTE_CODES[buf[start]]


class Words:
    """Runs between ASCII white space (0x20, 0x09-0x0D) are the units; texts are read with single spaces between."""

    def read(self, bodies: list[bytes]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
        words = [b.split() for b in bodies]
        off = np.zeros(len(bodies) + 1, np.int64)
        np.cumsum([len(w) for w in words], out=off[1:])
        buf = np.frombuffer(b" ".join(b" ".join(w) for w in words if w), np.uint8)
        gap = np.flatnonzero(buf == 32)
        if not off[-1]:
            return buf, gap, gap, off
        return buf, np.concatenate([[0], gap + 1]), np.concatenate([gap, [len(buf)]]), off

    def codes(self, buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        if not len(start):
            return np.zeros(0, np.uint64)
        low = int(start[0])
        p = Prefix(buf[low : int(end[-1])])
        return mixed(p.span(start - low, end - low) + (end - start).astype(np.uint64))


@dataclass(frozen=True)
class Spec:
    """units: how text is cut; length: units in a window; gram: units in an anchor."""

    units: Bytes | Words
    length: int
    gram: int


@dataclass(frozen=True)
class Deal:
    """How many groups and buckets there are, and parts of a bucket."""

    groups: int
    buckets: int
    parts: int

    @staticmethod
    def of(total: int) -> Deal:
        """For so many bytes of text."""
        grown = min(GROWTH, max(1.0, (total * ROW_BYTES / GROUP_BYTES / BUCKET_BYTES) ** 0.5))
        return Deal(1 + int(total / (GROUP_BYTES * grown)), 1 + int(total / (BUCKET_BYTES * grown)), math.ceil(grown))

    def bucket(self, anchor: np.ndarray) -> np.ndarray:
        return ((anchor >> np.uint64(20)) % np.uint64(self.buckets)).astype(np.int64)

    def part(self, anchor: np.ndarray) -> np.ndarray:
        return ((anchor >> np.uint64(20)) // np.uint64(self.buckets) % np.uint64(self.parts)).astype(np.int64)


@dataclass
class Runs:
    """Runs of consecutive windows of one document with one anchor: first unit, number of windows, anchor, document."""

    first: np.ndarray
    count: np.ndarray
    anchor: np.ndarray
    doc: np.ndarray


class Group:
    """The documents of one group in a fixed order (id, then bytes), with their runs of windows."""

    def __init__(self, spec: Spec, ids: np.ndarray, bodies: list[bytes]):
        order = sorted(range(len(ids)), key=lambda i: (ids[i], bodies[i]))
        self.spec, self.ids, self.bodies = spec, ids[order], [bodies[i] for i in order]
        self.buf, self.start, self.end, self.off = spec.units.read(self.bodies)
        self.runs = self._runs()

    def _runs(self) -> Runs:
        L, k = self.spec.length, self.spec.gram
        parts = []
        for at in range(0, max(0, len(self.start) - L + 1), CHUNK):
            stop = min(len(self.start), at + CHUNK + L - 1)
            h = mixed(gram_hash(self.spec.units.codes(self.buf, self.start[at:stop], self.end[at:stop]), k))
            low = sliding_min(h, L - k + 1)
            first = np.arange(at, at + len(low))
            doc = np.searchsorted(self.off, first, side="right") - 1
            whole = first + L <= self.off[doc + 1]
            first, doc, low = first[whole], doc[whole], low[whole]
            if len(first):
                new = np.flatnonzero(np.concatenate([[True], (low[1:] != low[:-1]) | (first[1:] != first[:-1] + 1)]))
                parts.append((first[new], np.diff(np.append(new, len(first))), low[new], doc[new]))
        if not parts:
            none = np.zeros(0, np.int64)
            return Runs(none, none, none.astype(np.uint64), none)
        return Runs(*(np.concatenate(x) for x in zip(*parts, strict=True)))

    def fragments(self, wanted: np.ndarray, deal: Deal) -> tuple[dict[int, Fragments], np.ndarray, np.ndarray, np.ndarray]:
        """By bucket the distinct fragments of the wanted anchors, its parts in order; and for every run of them, in that
        order: run, bucket, index."""
        r = self.runs
        take = np.flatnonzero(np.isin(r.anchor, wanted))
        bucket = deal.bucket(r.anchor[take])
        by = np.lexsort((deal.part(r.anchor[take]), bucket))
        take, bucket = take[by], bucket[by]
        begin = self.start[r.first[take]].tolist()
        stop = self.end[r.first[take] + r.count[take] + self.spec.length - 2].tolist()
        ids, anchors = self.ids[r.doc[take]], r.anchor[take]
        raw = self.buf.tobytes()
        out: dict[int, Fragments] = {}
        index = np.zeros(len(take), np.int64)
        cuts = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1], [True]])) if len(take) else np.zeros(1, np.int64)
        for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
            seen: dict[bytes, int] = {}
            index[lo:hi] = own = np.array([seen.setdefault(raw[s:e], len(seen)) for s, e in zip(begin[lo:hi], stop[lo:hi], strict=True)], np.int64)
            low = np.full(len(seen), NULL_ID, np.int64)
            np.minimum.at(low, own, ids[lo:hi])
            anchor = np.zeros(len(seen), np.uint64)
            anchor[own] = anchors[lo:hi]
            out[int(bucket[lo])] = Fragments(list(seen), low, anchor)
        return out, take, bucket, index

    def covered(self, take: np.ndarray, windows: Callable[[np.ndarray], np.ndarray]) -> np.ndarray:
        """A flag by unit: inside a window (of the taken runs) whose least id is below its document's. windows: gives the least
        ids of the windows of some of the taken runs, by their places among these."""
        r = self.runs
        edge = np.zeros(len(self.start) + 1, np.int32)
        ends = np.cumsum(r.count[take])
        at = 0
        while at < len(take):
            stop = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + CHUNK, "right")))
            some = take[at:stop]
            own = np.repeat(self.ids[r.doc[some]], r.count[some])
            hit = ranges(r.first[some], r.count[some])[(windows(np.arange(at, stop)) < own) & (own != NULL_ID)]
            edge[hit] += 1  # a window is in one run, so no place comes twice
            edge[hit + self.spec.length] -= 1
            at = stop
        return np.cumsum(edge[:-1]) > 0


@dataclass
class Fragments:
    body: list[bytes]
    low: np.ndarray
    anchor: np.ndarray

    def pack(self, z: zstandard.ZstdCompressor) -> bytes:
        size = np.array([len(b) for b in self.body], np.int64)
        return z.compress(b"".join([len(self.body).to_bytes(8, "little"), self.low.tobytes(), self.anchor.tobytes(), size.tobytes(), *self.body]))


class Packed:
    """The fragments of a group as they were sent, read part by part."""

    def __init__(self, x: bytes, deal: Deal):
        self.raw = _open(x)
        n = int.from_bytes(self.raw[:8], "little")
        self.low = np.frombuffer(self.raw, np.int64, n, 8)
        self.anchor = np.frombuffer(self.raw, np.uint64, n, 8 + 8 * n)
        self.at = np.concatenate([[0], np.cumsum(np.frombuffer(self.raw, np.int64, n, 8 + 16 * n))]) + 8 + 24 * n
        self.cuts = np.searchsorted(deal.part(self.anchor), np.arange(deal.parts + 1)).tolist()

    def bodies(self, lo: int, hi: int) -> list[bytes]:
        at, raw = self.at[lo : hi + 1].tolist(), self.raw
        return [raw[s:e] for s, e in zip(at[:-1], at[1:], strict=True)]


def _open(x: bytes) -> bytes:
    return zstandard.ZstdDecompressor().decompress(x, max_output_size=max(1, zstandard.frame_content_size(x)))


#: A resolver gets distinct fragments (bodies, least ids, anchors) and returns, for each, the least id of every window.
Resolver = Callable[[list[bytes], np.ndarray, np.ndarray], list[np.ndarray]]


def resolve_bucket(deal: Deal, resolver: Resolver, gids: list[int], payloads: list[bytes]) -> list[tuple[int, bytes]]:
    """What each group's fragments of one bucket get back: their anchors and their windows' least ids, as runs of equal ones."""
    sent = sorted(zip(gids, payloads, strict=True), key=lambda x: x[0])
    packed = [Packed(x, deal) for _, x in sent]
    told: list[list[tuple]] = [[] for _ in sent]
    for part in range(deal.parts):
        seen: dict[bytes, int] = {}
        where = []
        for f in packed:
            where.append(np.array([seen.setdefault(b, len(seen)) for b in f.bodies(f.cuts[part], f.cuts[part + 1])], np.int64))
        if not seen:
            continue
        low, anchor = np.full(len(seen), NULL_ID, np.int64), np.zeros(len(seen), np.uint64)
        for f, own in zip(packed, where, strict=True):
            lo, hi = f.cuts[part], f.cuts[part + 1]
            np.minimum.at(low, own, f.low[lo:hi])
            anchor[own] = f.anchor[lo:hi]
        least = resolver(list(seen), low, anchor)
        count = np.array([len(x) for x in least], np.int64)
        flat_least = np.concatenate(least).astype(np.int64)
        del least
        off = np.cumsum(count) - count
        for t, own in zip(told, where, strict=True):
            if len(own):
                t.append((count[own].astype(np.int32), *_runs_of(flat_least[ranges(off[own], count[own])])))
    z = zstandard.ZstdCompressor(level=3)
    out = []
    for (g, _), f, t in zip(sent, packed, told, strict=True):
        counts, values, times = (np.concatenate(x) for x in zip(*t, strict=True)) if t else (np.zeros(0, np.int32), np.zeros(0, np.int64), np.zeros(0, np.int32))
        head = len(counts).to_bytes(8, "little") + len(values).to_bytes(8, "little")
        out.append((g, z.compress(b"".join([head, f.anchor.tobytes(), values.tobytes(), counts.tobytes(), times.tobytes()]))))
    return out


def _runs_of(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(values, how often each follows) of neighbours that are equal."""
    at = np.flatnonzero(np.concatenate([[True], x[1:] != x[:-1]]))
    return x[at], np.diff(np.append(at, len(x))).astype(np.int32)


def _answer(x: bytes) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(anchors, offsets, least ids) of one answer."""
    raw = _open(x)
    n, m = int.from_bytes(raw[:8], "little"), int.from_bytes(raw[8:16], "little")
    anchors = np.frombuffer(raw, np.uint64, n, 16)
    values = np.frombuffer(raw, np.int64, m, 16 + 8 * n)
    counts = np.frombuffer(raw, np.int32, n, 16 + 8 * (n + m))
    times = np.frombuffer(raw, np.int32, m, 16 + 8 * (n + m) + 4 * n)
    return anchors, np.concatenate([[0], np.cumsum(counts, dtype=np.int64)]), np.repeat(values, times)


def _group(spec: Spec, t: pa.Table) -> Group:
    t = t.combine_chunks()
    ids = np.array([NULL_ID if d is None else d for d in t.column("doc_id").to_pylist()], np.int64)
    return Group(spec, ids, [_open(x) for x in t.column("body").to_pylist()])


def cover(docs: DataFrame, spec: Spec, resolver: Resolver, report: Callable[[Group, np.ndarray], pa.Table], schema: str) -> DataFrame:
    """report(group, covered units) for all groups of `docs` (columns doc_id, text)."""
    total = docs.agg(F.sum(F.octet_length("text")).alias("n")).head()["n"] or 0
    deal = Deal.of(total)

    def pack(batches):
        z = zstandard.ZstdCompressor(level=3)
        for b in batches:
            data, off = flat(b.column("text"))
            raw, o = data.tobytes(), off.tolist()
            yield pa.RecordBatch.from_arrays([b.column("gid"), b.column("doc_id"), pa.array([z.compress(raw[s:e]) for s, e in zip(o[:-1], o[1:], strict=True)], pa.binary())], ["gid", "doc_id", "body"])

    rows = docs.select(F.pmod(F.xxhash64(F.col("doc_id").cast("long")), F.lit(deal.groups)).cast("int").alias("gid"), F.col("doc_id").cast("long").alias("doc_id"), F.col("text"))
    dealt = rows.mapInArrow(pack, "gid int, doc_id long, body binary").repartition("gid")

    def anchors(key, t):
        g = _group(spec, t)
        pair = np.unique(np.rec.fromarrays([g.runs.anchor, g.ids[g.runs.doc] if len(g.ids) else g.runs.doc]))
        anchor, n = np.unique(pair["f0"], return_counts=True)
        bucket = deal.bucket(anchor)
        by = np.argsort(bucket, kind="stable")
        anchor, n, bucket = anchor[by], n[by], bucket[by]
        at = np.flatnonzero(np.concatenate([[True], bucket[1:] != bucket[:-1]])) if len(bucket) else np.zeros(0, np.int64)
        ends = np.append(at[1:], len(bucket))
        return pa.table({
            "bucket": pa.array(bucket[at].astype(np.int32)),
            "gid": pa.array([key[0].as_py()] * len(at), pa.int32()),
            "anchors": pa.array([anchor[s:e].tobytes() for s, e in zip(at, ends, strict=True)], pa.binary()),
            "many": pa.array([np.packbits(n[s:e] > 1).tobytes() for s, e in zip(at, ends, strict=True)], pa.binary()),
        })

    def shared(t):
        t = t.combine_chunks()
        gids = t.column("gid").to_pylist()
        own = [np.frombuffer(x, np.uint64) for x in t.column("anchors").to_pylist()]
        many = [np.unpackbits(np.frombuffer(x, np.uint8), count=len(a)) for x, a in zip(t.column("many").to_pylist(), own, strict=True)]
        value = np.concatenate(own)
        uniq, back, n = np.unique(value, return_inverse=True, return_counts=True)
        twice = (n > 1) | (np.bincount(back, weights=np.concatenate(many), minlength=len(uniq)) > 0)
        keep, at = twice[back], 0
        out_g, out_a = [], []
        for g, a in zip(gids, own, strict=True):
            got = a[keep[at : at + len(a)]]
            at += len(a)
            if len(got):
                out_g.append(g)
                out_a.append(got.tobytes())
        return pa.table({"gid": pa.array(out_g, pa.int32()), "anchors": pa.array(out_a, pa.binary())})

    def send(key, left, right):
        if not left.num_rows or not right.num_rows:
            return pa.table({"bucket": pa.array([], pa.int32()), "gid": pa.array([], pa.int32()), "payload": pa.array([], pa.binary())})
        wanted = np.concatenate([np.frombuffer(x, np.uint64) for x in right.column("anchors").to_pylist()])
        out, *_ = _group(spec, left).fragments(wanted, deal)
        z = zstandard.ZstdCompressor(level=3)
        return pa.table({"bucket": pa.array(list(out), pa.int32()), "gid": pa.array([key[0].as_py()] * len(out), pa.int32()), "payload": pa.array([f.pack(z) for f in out.values()], pa.binary())})

    def resolve(key, t):
        t = t.combine_chunks()
        got = resolve_bucket(deal, resolver, t.column("gid").to_pylist(), t.column("payload").to_pylist())
        return pa.table({"gid": pa.array([g for g, _ in got], pa.int32()), "bucket": pa.array([key[0].as_py()] * len(got), pa.int32()), "answer": pa.array([x for _, x in got], pa.binary())})

    def finish(key, left, right):
        g = _group(spec, left)
        answers = {b: _answer(x) for b, x in zip(right.column("bucket").to_pylist(), right.column("answer").to_pylist(), strict=True)}
        if not answers:
            return report(g, np.zeros(len(g.start), bool))
        wanted = np.unique(np.concatenate([a for a, _, _ in answers.values()]))
        _, take, bucket, index = g.fragments(wanted, deal)
        base, off, low, n, at = np.zeros(deal.buckets, np.int64), [], [], 0, 0
        for b, (_, o, x) in answers.items():
            base[b] = n
            off.append(o[:-1] + at)
            low.append(x)
            n, at = n + len(o) - 1, at + len(x)
        begin, least = np.concatenate(off)[base[bucket] + index], np.concatenate(low)
        return report(g, g.covered(take, lambda some: least[ranges(begin[some], g.runs.count[take[some]])]))

    found = dealt.groupBy("gid").applyInArrow(anchors, "bucket int, gid int, anchors binary, many binary").groupBy("bucket").applyInArrow(shared, "gid int, anchors binary")
    sent = dealt.groupBy("gid").cogroup(found.groupBy("gid")).applyInArrow(send, "bucket int, gid int, payload binary")
    answers = sent.groupBy("bucket").applyInArrow(resolve, "gid int, bucket int, answer binary")
    return dealt.groupBy("gid").cogroup(answers.groupBy("gid")).applyInArrow(finish, schema)
