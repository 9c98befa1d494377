"""Suffix-array dedup: bytes covered by a long string that also starts in a document with a smaller id are removed.

Within a bucket of fragments (see repeats.py) suffixes are sorted by a merge sort that works on all runs of a level at
once. Two suffixes are compared through prefix polynomial hashes: a binary search over span equality finds their common
extension in log2(length) steps, the next byte decides. Neighbours whose extension reaches the window length form a
class, whose bytes are then compared themselves; on a hash collision the bucket is sorted again with another base.

Edge cases: null and empty texts have 0 bytes, none removed; texts shorter than the window keep all; rows with one id do
not cover each other; rows without id are kept whole and cover none; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import BASES, BYTE_CODES, NULL_ID, Prefix, gram_hash, mixed, ranges, sha_hex, table
from .repeats import Bytes, Group, Spec, cover

MIN_BYTES = 50
GRAM_BYTES = 18


class Collision(Exception):
    pass


class Suffixes:
    """Order of suffixes of one buffer, compared over their first `depth` bytes."""

    def __init__(self, buf: np.ndarray, depth: int, base: int = BASES[0]):
        self.buf, self.depth, self.hash = buf, depth, Prefix(buf, base)
        n = max(0, len(buf) - depth + 1)
        #: Hash of the whole window from every byte, and its first bytes as one number.
        self.whole = (self.hash.sums[depth : depth + n] - self.hash.sums[:n]) * self.hash.up[:n]
        self.lead = min(8, depth)
        self.head = np.zeros(n, np.uint64)
        for i in range(self.lead):
            self.head = (self.head << np.uint64(8)) | buf[i : i + n]

    def extension(self, x: np.ndarray, y: np.ndarray, low: int = 0) -> np.ndarray:
        """Length of the common extension of the suffixes at x and y, from `low` up to depth - 1, by span equality."""
        low, high = np.full(len(x), low, np.int64), np.full(len(x), self.depth - 1, np.int64)
        while True:
            on = np.flatnonzero(low < high)
            if not len(on):
                return low
            mid = (low[on] + high[on] + 1) >> 1
            same = self.hash.span(x[on], x[on] + mid) == self.hash.span(y[on], y[on] + mid)
            low[on[same]] = mid[same]
            high[on[~same]] = mid[~same] - 1

    def at_most(self, x: np.ndarray, y: np.ndarray) -> np.ndarray:
        """Whether suffix x sorts before suffix y or ties with it."""
        out = np.ones(len(x), bool)
        other = np.flatnonzero(self.whole[x] != self.whole[y])
        hx, hy = self.head[x[other]], self.head[y[other]]
        out[other] = hx < hy
        other = other[hx == hy]
        if len(other):
            x, y = x[other], y[other]
            n = self.extension(x, y, self.lead if self.lead < self.depth else 0)
            cx, cy = self.buf[x + n], self.buf[y + n]
            if (cx == cy).any():
                raise Collision
            out[other] = cx < cy
        return out

    def sort(self, at: np.ndarray, part: np.ndarray) -> np.ndarray:
        """Order of suffixes `at` within equal `part` (ascending): bottom-up merge sort of all parts at once.

        At each level the right run's elements are ranked in the left run by binary search; counts of these ranks
        give the left run's places.
        """
        n = len(at)
        begin = np.flatnonzero(np.concatenate([[True], part[1:] != part[:-1]])) if n else np.zeros(0, np.int64)
        size = np.diff(np.append(begin, n))
        order, width = np.arange(n), 1
        while len(size) and width < size.max():
            large = size > width
            pos = ranges(begin[large], size[large])
            rank = pos - np.repeat(begin[large], size[large])
            block = pos - rank % (2 * width)
            right = rank % (2 * width) >= width
            me, start = pos[right], block[right]
            low, high = start.copy(), start + width
            mine = at[order[me]]
            while True:
                on = np.flatnonzero(low < high)
                if not len(on):
                    break
                mid = (low[on] + high[on]) >> 1
                before = self.at_most(at[order[mid]], mine[on])
                low[on[before]] = mid[before] + 1
                high[on[~before]] = mid[~before]
            ahead = np.zeros(n + 2, np.int64)
            np.cumsum(np.bincount(low, minlength=n + 1), out=ahead[1:])
            left = pos[~right]
            to_left = left + ahead[left + 1] - ahead[block[~right]]
            to_right = me - width + (low - start)
            moved_left, moved_right = order[left], order[me]
            order[to_left], order[to_right] = moved_left, moved_right
            width *= 2
        return order

    def classes(self, at: np.ndarray, part: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(order, first of a class) of suffixes that agree over depth bytes; verified byte by byte."""
        order = self.sort(at, part)
        x, y = at[order[:-1]], at[order[1:]]
        same = (part[order[1:]] == part[order[:-1]]) & (self.whole[x] == self.whole[y])
        check = np.flatnonzero(same)
        for s in range(0, len(check), 1 << 16):
            c = check[s : s + (1 << 16), None]
            if (self.buf[x[c] + np.arange(self.depth)] != self.buf[y[c] + np.arange(self.depth)]).any():
                raise Collision
        return order, np.concatenate([[True], ~same])


def least_ids(bodies: list[bytes], low: np.ndarray, anchor: np.ndarray, length: int = MIN_BYTES, gram: int = GRAM_BYTES) -> list[np.ndarray]:
    """For every distinct fragment the least id of each of its windows."""
    out = [np.full(len(b) - length + 1, d, np.int64) for b, d in zip(bodies, low.tolist(), strict=True)]
    uniq, back, n = np.unique(anchor, return_inverse=True, return_counts=True)
    rivals = np.flatnonzero(n[back] > 1)  # a lone fragment's windows are its own
    if not len(rivals):
        return out
    buf = np.frombuffer(b"".join(bodies[i] for i in rivals.tolist()), np.uint8)
    off = np.concatenate([[0], np.cumsum([len(bodies[i]) for i in rivals.tolist()])])
    count = np.diff(off) - length + 1
    at = ranges(off[:-1], count)
    frag = np.repeat(np.arange(len(rivals)), count)
    # Equal windows hold their anchor at the same place, so suffixes are sorted by anchor and place.
    h = mixed(gram_hash(BYTE_CODES[buf], gram))
    own = np.repeat(anchor[rivals], np.diff(off))[: len(h)]
    spots = np.flatnonzero(h == own)
    place = spots[np.searchsorted(spots, at)] - at
    part = back[rivals][frag] * length + place
    by = np.argsort(part, kind="stable")
    at, frag, part = at[by], frag[by], part[by]
    for base in BASES:
        try:
            order, first = Suffixes(buf, length, base).classes(at, part)
            break
        except Collision:
            continue
    else:
        raise ArithmeticError("hash collisions under every base")
    begin = np.flatnonzero(first)
    least = np.minimum.reduceat(low[rivals][frag[order]], begin)
    value = np.empty(len(at), np.int64)
    value[order] = np.repeat(least, np.diff(np.append(begin, len(at))))
    flat_value = np.empty(len(at), np.int64)
    flat_value[by] = value
    cut = np.concatenate([[0], np.cumsum(count)])
    for k, i in enumerate(rivals.tolist()):
        out[i] = flat_value[cut[k] : cut[k + 1]]
    return out


def suffix_dedup(docs: DataFrame, min_bytes: int = MIN_BYTES, with_bytes: bool = False) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256 of every row; with_bytes adds the bytes that stay, as `kept`."""
    gram = max(1, min(GRAM_BYTES, min_bytes // 2))

    def report(g: Group, covered: np.ndarray) -> pa.Table:
        n_bytes, removed, spans, digest, kept = [], [], [], [], []
        for s, e in zip(g.off[:-1].tolist(), g.off[1:].tolist(), strict=True):
            c = covered[s:e]
            left = g.buf[s:e][~c].tobytes()
            n_bytes.append(e - s)
            removed.append(e - s - len(left))
            spans.append(int(c[:1].sum() + (c[1:] & ~c[:-1]).sum()))
            digest.append(sha_hex(left))
            kept.append(left)
        ids = pa.array([None if d == NULL_ID else d for d in g.ids.tolist()], pa.int64())
        cols = {"doc_id": ids, "n_bytes": pa.array(n_bytes, pa.int64()), "n_removed": pa.array(removed, pa.int64()), "n_spans": pa.array(spans, pa.int64()), "kept_sha256": pa.array(digest, pa.string())}
        return pa.table(cols | ({"kept": pa.array(kept, pa.binary())} if with_bytes else {}))

    def resolver(bodies, low, anchor):
        return least_ids(bodies, low, anchor, min_bytes, gram)

    schema = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string" + (", kept binary" if with_bytes else "")
    return cover(docs.select("doc_id", F.col("text")), Spec(Bytes(), min_bytes, gram), resolver, report, schema)


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffix_dedup(table(spark, sf_dir, "documents"))


#: DuckDB: every window of every text by its hash, the least id of each, then the covered runs. Texts are read as hex.
OP5_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
w AS (SELECT rid, doc_id, p, md5_number(substr(h, 2 * p + 1, 100)) AS k FROM (SELECT rid, doc_id, h, unnest(generate_series(0, length(h) // 2 - 50)) AS p FROM d WHERE length(h) >= 100)),
l AS (SELECT k, min(doc_id) AS low FROM w GROUP BY k HAVING count(*) > 1),
hit AS (SELECT rid, p FROM w JOIN l USING (k) WHERE low < doc_id),
r AS (SELECT rid, p, sum(fresh) OVER (PARTITION BY rid ORDER BY p) AS run FROM (SELECT rid, p, CASE WHEN p <= lag(p) OVER (PARTITION BY rid ORDER BY p) + 50 THEN 0 ELSE 1 END AS fresh FROM hit)),
s AS (SELECT rid, run, min(p) AS b, max(p) + 50 AS e FROM r GROUP BY rid, run),
g AS (SELECT rid, run, b, e, lag(e, 1, 0) OVER (PARTITION BY rid ORDER BY b) AS a FROM s),
o AS (SELECT rid, count(*) AS n, sum(e - b) AS gone, max(e) AS last, string_agg(substr(h, 2 * a + 1, 2 * (b - a)), '' ORDER BY b) AS front FROM g JOIN d USING (rid) GROUP BY rid)
SELECT doc_id, (length(h) // 2)::BIGINT AS n_bytes, coalesce(gone, 0)::BIGINT AS n_removed, coalesce(n, 0)::BIGINT AS n_spans,
  sha256(unhex(CASE WHEN last IS NULL THEN h ELSE front || substr(h, 2 * last + 1) END)) AS kept_sha256
FROM d LEFT JOIN o USING (rid)
"""
