"""Document fingerprints from prefix polynomial hashes.

A document's code points get two modular prefix arrays (primes 2**31-1 and 2**31-19). Any span's hash then comes from
two entries of each, which answers span equality in constant time and longest common extensions by binary search.
The fingerprint is a one-permutation min-hash sketch of the hashes of all spans of GRAM code points, whatever the length of the
text: BINS values of 16 bits, empty bins filled from the next full one. The likeness of two fingerprints turns the share of
agreeing bins, an estimate of the Jaccard index J of the span sets, into the Dice index 2J / (1 + J).

Edge cases: null text counts as empty; texts shorter than a span are one span; the empty text has the all-zero
fingerprint; equal texts have equal fingerprints and likeness 1; a lone document is its own next. Ties in id are
ordered by text; null ids come first. Other columns are ignored.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import NULL_ID, longs, mixed, partitions, table

GRAM = 8
BINS = 128
#: Bytes of input behind one range of ids, about; it bounds the memory of a task.
RANGE_BYTES = 32 << 20
#: Spark gives about 2**63 where it does not know a size.
UNKNOWN_BYTES = 1 << 60
#: The two moduli and a base for each.
MODULI = ((2**31 - 1, 1_000_003_919), (2**31 - 19, 741_103_597))


def _fold(x: np.ndarray, p: int) -> np.ndarray:
    """x mod p for uint64 x, by the closeness of p to 2**31."""
    c = np.uint64(2**31 - p)
    low, s = np.uint64(2**31 - 1), np.uint64(31)
    if c == 1:
        x = (x & low) + (x >> s)
        x = (x & low) + (x >> s)
    else:
        x = x % np.uint64(p)
        return x
    return np.where(x >= p, x - np.uint64(p), x)


_POWERS: dict[int, np.ndarray] = {}


def _powers(p: int, base: int, n: int) -> np.ndarray:
    """base**0 .. base**(n-1) mod p, grown by doubling and kept."""
    have = _POWERS.get(p)
    if have is None:
        have = np.array([1, base], np.uint64)
    while len(have) < n:
        step = np.uint64(pow(base, len(have), p))
        have = np.concatenate([have, _fold(have * step, p)])
    _POWERS[p] = have
    return have[:n]


class PrefixHash:
    """Modular prefix arrays of one sequence of code points.

    The arrays hold sums of (c[i] + 1) * base**i; a span's sum is scaled to an exponent that both sides share.
    """

    def __init__(self, text: str):
        self.code = np.frombuffer(text.encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        self.n = len(self.code)
        self.sums = []
        for p, base in MODULI:
            terms = _fold((self.code + np.uint64(1)) * _powers(p, base, self.n), p)
            out = np.zeros(self.n + 1, np.uint64)
            np.cumsum(terms, out=out[1:])  # below 2**62 for any text under 2**31 code points
            self.sums.append(_fold(out, p))

    def span(self, start, end, at: int | None = None) -> np.ndarray:
        """64-bit hash of [start, end), both arrays, scaled to exponent `at` (at least every start)."""
        start, end = np.atleast_1d(start), np.atleast_1d(end)
        at = self.n if at is None else at
        parts = []
        for (p, base), sums in zip(MODULI, self.sums, strict=True):
            diff = _fold(sums[end] + np.uint64(p) - sums[start], p)
            parts.append(_fold(diff * _powers(p, base, at + 1)[at - start], p))
        return (parts[0] << np.uint64(32)) | parts[1]

    def grams(self, k: int) -> np.ndarray:
        """Hashes of all spans of k code points, comparable between texts."""
        m = self.n - k + 1
        starts = np.arange(m)
        raw = []
        for (p, base), sums in zip(MODULI, self.sums, strict=True):
            diff = _fold(sums[k:] + np.uint64(p) - sums[:m], p)
            raw.append(_fold(diff * _inverse(p, base, m)[starts], p))
        return (raw[0] << np.uint64(32)) | raw[1]


_INVERSE: dict[int, np.ndarray] = {}


def _inverse(p: int, base: int, n: int) -> np.ndarray:
    have = _INVERSE.get(p)
    if have is None:
        have = np.array([1, pow(base, -1, p)], np.uint64)
    while len(have) < n:
        step = np.uint64(pow(pow(base, -1, p), len(have), p))
        have = np.concatenate([have, _fold(have * step, p)])
    _INVERSE[p] = have
    return have[:n]


def spans_equal(a: PrefixHash, i: int, b: PrefixHash, j: int, length: int) -> bool:
    """Whether a[i:i+length] == b[j:j+length], by hash."""
    if i + length > a.n or j + length > b.n:
        return False
    at = max(i, j)
    return bool(a.span(i, i + length, at)[0] == b.span(j, j + length, at)[0])


def common_extension(a: PrefixHash, i: int, b: PrefixHash, j: int) -> int:
    """Length of the longest common prefix of a[i:] and b[j:], by binary search over span equality."""
    low, high = 0, min(a.n - i, b.n - j)
    while low < high:
        mid = (low + high + 1) // 2
        low, high = (mid, high) if spans_equal(a, i, b, j, mid) else (low, mid - 1)
    return low


def sketch(text: str) -> np.ndarray:
    """BINS values of 16 bits; zero everywhere for the empty text."""
    if not text:
        return np.zeros(BINS, np.uint16)
    h = PrefixHash(text)
    values = mixed(h.grams(min(GRAM, h.n)))
    bins = (values >> np.uint64(57)).astype(np.int64)
    rest = values & np.uint64(2**57 - 1)
    best = np.full(BINS, np.iinfo(np.uint64).max, np.uint64)
    np.minimum.at(best, bins, rest)
    full = np.flatnonzero(best != np.iinfo(np.uint64).max)
    #: An empty bin takes the next full bin's value, mixed with the distance, as densification asks for.
    where = np.searchsorted(full, np.arange(BINS)) % len(full)
    away = (full[where] - np.arange(BINS)) % BINS
    filled = mixed(best[full[where]] + away.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15))
    return ((filled >> np.uint64(16)) & np.uint64(0xFFFF)).astype(np.uint16)


def to_hex(s: np.ndarray) -> str:
    return s.astype(">u2").tobytes().hex()


def likeness(a: np.ndarray, b: np.ndarray) -> float:
    j = float(np.mean(a == b)) if a.any() or b.any() else 1.0
    return 2 * j / (1 + j)


def edited(text: str, following: str) -> str:
    """The last quarter of the code points gives way to the first as many of the next text."""
    m = len(text) // 4
    return text[: len(text) - m] + following[:m] if m else text


def fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_chars, fingerprint of every row, in one pass without a shuffle."""

    def run(batches):
        for b in batches:
            texts = [t or "" for t in b.column("text").to_pylist()]
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.array([len(t) for t in texts], pa.int64()), pa.array([to_hex(sketch(t)) for t in texts], pa.string())], ["id", "n_chars", "fingerprint"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, n_chars long, fingerprint string").withColumnRenamed("id", id_col)


def edit_report(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text and of its edit with the next text; see op10.

    Rows are dealt to id ranges, compressed. The first row of each range is also sent to the range before it, so every
    task sees the text that follows its last one; the boundaries are one id per range.
    """
    spark = docs.sparkSession
    size = int(str(docs._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    n = max(4 * partitions(spark), size // RANGE_BYTES if size < UNKNOWN_BYTES else 0)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text"))
    cuts = rows.agg(F.percentile_approx("doc_id", [i / n for i in range(1, n)], 100 * n).alias("c")).head()["c"] if n > 1 else []
    edges = np.array(sorted(set(cuts or [])), np.int64)
    part = F.when(F.col("doc_id").isNull(), 0).otherwise(_bucket(edges))
    #: One row per range: its smallest id. The ranges are as many as partitions, never as many as rows.
    first = {r["part"]: r["low"] for r in rows.groupBy(part.alias("part")).agg(F.min(F.coalesce("doc_id", F.lit(-(2**63)))).alias("low")).collect()}
    order = sorted(first)
    before = {first[p]: order[i - 1] for i, p in enumerate(order)}
    null_low = -(2**63)

    def pack(batches):
        z = zstandard.ZstdCompressor(level=3)
        for b in batches:
            ids = longs(b.column("doc_id"))
            parts = np.where(ids == NULL_ID, 0, np.searchsorted(edges, ids, side="left"))
            bodies = [z.compress((t or "").encode("utf-8", "surrogatepass")) for t in b.column("text").to_pylist()]
            look = np.array([i for i, d in enumerate(ids.tolist()) if (null_low if d == NULL_ID else d) in before], np.int64)
            take = np.concatenate([np.arange(len(ids)), look])
            ahead = np.concatenate([np.zeros(len(ids), bool), np.ones(len(look), bool)])
            key = ids.copy()
            key[key == NULL_ID] = null_low
            to = np.concatenate([parts, np.array([before[d] for d in key[look].tolist()], np.int64)])
            yield pa.RecordBatch.from_arrays([pa.array(to.astype(np.int32)), pa.array(ahead), b.column("doc_id").take(pa.array(take)), pa.array([bodies[i] for i in take.tolist()], pa.binary())], ["part", "ahead", "doc_id", "body"])

    def work(t: pa.Table) -> pa.Table:
        un = zstandard.ZstdDecompressor()
        ids = t.column("doc_id").to_pylist()
        body = t.column("body").to_pylist()
        ahead = t.column("ahead").to_pylist()
        key = lambda i: (ids[i] is not None, ids[i] or 0)
        text = lambda i: un.decompress(body[i], max_output_size=max(1, zstandard.frame_content_size(body[i]))).decode("utf-8", "surrogatepass")
        own = sorted((i for i in range(len(ids)) if not ahead[i]), key=key)
        out = own
        ties = [i for i in range(1, len(own)) if key(own[i]) == key(own[i - 1])]
        if ties:
            out = sorted(own, key=lambda i: (key(i), text(i)))
        later = sorted((i for i in range(len(ids)) if ahead[i]), key=lambda i: (key(i), text(i)))
        if not out:
            return pa.Table.from_batches([], schema=OUT)
        chain = [*out, later[0] if later else out[0]]
        cols: list[list] = [[] for _ in OUT]
        here = text(chain[0])
        print_here = sketch(here)
        for a, b in zip(chain, chain[1:], strict=False):
            nxt = text(b)
            print_next = sketch(nxt)
            new = edited(here, nxt)
            print_new = sketch(new)
            row = (ids[a], len(here), hashlib.sha256(new.encode("utf-8", "surrogatepass")).hexdigest(), to_hex(print_here), to_hex(print_new), likeness(print_here, print_new), likeness(print_here, print_next))
            for c, v in zip(cols, row, strict=True):
                c.append(v)
            here, print_here = nxt, print_next
        return pa.Table.from_arrays([pa.array(c, f.type) for c, f in zip(cols, OUT, strict=True)], schema=OUT)

    dealt = rows.mapInArrow(pack, "part int, ahead boolean, doc_id long, body binary")
    return dealt.groupBy("part").applyInArrow(work, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double")


OUT = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64())])


def _bucket(edges: np.ndarray):
    """Number of edges below the id, as a Column (edges: at most four per partition)."""
    if not len(edges):
        return F.lit(0)
    cuts = F.array(*(F.lit(int(e)) for e in edges)) if len(edges) < 64 else F.from_json(F.lit("[" + ",".join(map(str, edges.tolist())) + "]"), "array<bigint>")
    return F.size(F.filter(cuts, lambda e: e < F.col("doc_id")))


def op10_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return edit_report(table(spark, sf_dir, "documents"))
