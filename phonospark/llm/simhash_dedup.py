"""SimHash near-dedup: fingerprints within a few bits are linked; linked documents form components.

Fingerprint: XXH64 (seed 42) of every word shingle, a bit is 1 if set in over half of them. Copies share a fingerprint, so
links are sought between distinct fingerprints only. Two fingerprints within r bits agree on at least s of s + r
blocks of bits, so rows meet under the keys of s-subsets of blocks (r = 3, s = 3: 20 keys of about 32 bits); that replaces
all pairs and loses none. Within a key, a pivot table holds every fingerprint's Hamming distances to PIVOTS reference
fingerprints: a pair whose largest coordinate difference exceeds r cannot be within r bits and is discarded; survivors are
verified. A key with many fingerprints is split again by the blocks of its remaining bits, so no task holds a large group.
Each key yields a spanning forest of its links, not all pairs. Components come from alternating large-star and
small-star steps over the edges, checkpointed in the shared folder.

Words are runs between ASCII white space of the text with A-Z in lower case. Edge cases: null or empty texts have
fingerprint 0 (linked like any other); fewer words than a shingle: the whole sequence; repeated rows stay, each with its
component; a null id never is a component id unless all are null; extra columns are ignored.
"""

from __future__ import annotations

import itertools

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import checkpoint_dir, longs, release, slices, table

BITS = 64
RADIUS = 3
SEED = 42
#: References of the pivot table; any fixed draw serves.
PIVOTS = np.random.default_rng(64).integers(0, 2**63, 16, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
#: Fingerprints that one key may hold before it is split further.
SPLIT = 256
#: Fingerprints under one key that a task may get; keys with more are dealt out by further blocks before the shuffle.
HOT = 4096
_SPACE = bytes(32 if b in (32, 9, 10, 11, 12, 13) else b + 32 if 65 <= b <= 90 else b for b in range(256))


def shingle_hashes(text: bytes, shingle: int):
    """Yields arrays of the XXH64 of a text's word shingles, repeats included; fewer words give one of all, none nothing."""
    words = text.translate(_SPACE).split()
    if not words:
        return
    joined = b" ".join(words)
    m = max(1, len(words) - shingle + 1)
    if m == 1:
        yield np.array([xxhash.xxh64_intdigest(joined, SEED)], np.uint64)
        return
    gap = np.flatnonzero(np.frombuffer(joined, np.uint8) == 32)
    begin = np.concatenate([[0], gap + 1]).tolist()
    end = np.concatenate([gap, [len(joined)]]).tolist()
    h = xxhash.xxh64_intdigest
    for at in range(0, m, 1 << 15):
        stop = min(m, at + (1 << 15))
        yield np.array([h(joined[s:e], SEED) for s, e in zip(begin[at:stop], end[at + shingle - 1 : stop + shingle - 1], strict=True)], np.uint64)


def fingerprint(text: bytes, shingle: int) -> int:
    """The 64-bit fingerprint of one UTF-8 text."""
    m, half = 0, np.zeros(BITS, np.int64)
    for part in shingle_hashes(text, shingle):
        m += len(part)
        half += np.unpackbits(part.astype(">u8").view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
    return int.from_bytes(np.packbits(half * 2 > m).tobytes(), "big") if m else 0


def fingerprints(docs: DataFrame, shingle: int, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """id, fp (the fingerprint as a signed long) and the columns in keep, without a shuffle."""
    keep = keep or []

    def run(batches):
        for b in slices(batches, text_col):
            fps = [fingerprint(t.encode("utf-8", "surrogatepass") if t else b"", shingle) for t in b.column(text_col).to_pylist()]
            yield pa.RecordBatch.from_arrays([*(b.column(c) for c in [id_col, *keep]), pa.array(np.array(fps, np.uint64).view(np.int64))], [id_col, *keep, "fp"])

    rows = docs.select(*dict.fromkeys([id_col, *keep, text_col]))
    head = ", ".join(f"`{c}` {rows.schema[c].dataType.simpleString()}" for c in [id_col, *keep])
    return rows.mapInArrow(run, f"{head}, fp long")


def block_masks(bits: np.ndarray | list[int], blocks: int) -> list[int]:
    """Masks of the given bit positions in consecutive blocks of about equal size."""
    return [sum(1 << int(b) for b in part) for part in np.array_split(np.asarray(bits), blocks) if len(part)]


def key_masks(radius: int = RADIUS, same: int = 3) -> list[int]:
    """Masks of which any two fingerprints within the radius agree on at least one."""
    blocks = block_masks(np.arange(BITS), radius + same)
    return [sum(c) for c in itertools.combinations(blocks, same)]


def pivot_table(fp: np.ndarray) -> np.ndarray:
    """Hamming distances of every fingerprint to every reference."""
    return np.bitwise_count(fp[:, None] ^ PIVOTS[None, :])


def near_pairs(fp: np.ndarray, pivots: np.ndarray, a: np.ndarray, b: np.ndarray, radius: int) -> np.ndarray:
    """Which of the pairs (a, b) are within the radius: pivot test first, survivors verified."""
    live = np.arange(len(a))
    for p in range(0, pivots.shape[1], 4):
        gap = np.abs(pivots[a[live], p : p + 4].astype(np.int16) - pivots[b[live], p : p + 4])
        live = live[gap.max(axis=1) <= radius]
    ok = np.zeros(len(a), bool)
    ok[live] = np.bitwise_count(fp[a[live]] ^ fp[b[live]]) <= radius
    return ok


def _roots(parent: np.ndarray) -> np.ndarray:
    while True:
        up = parent[parent]
        if np.array_equal(up, parent):
            return parent
        parent = up


def forest(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Least reachable index of every node, by hooking and pointer jumping."""
    parent = np.arange(n)
    while len(a):
        x, y = parent[a], parent[b]
        on = x != y
        if not on.any():
            break
        a, b, x, y = a[on], b[on], x[on], y[on]
        low, high = np.minimum(x, y), np.maximum(x, y)
        np.minimum.at(parent, high, low)
        parent = _roots(parent)
    return parent


def links_within(fp: np.ndarray, group: np.ndarray, free: np.ndarray, radius: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges (indices) that connect whatever is within the radius in equal groups (sorted ascending).

    free: the mask of bits on which members of a group may differ. Large groups are split by blocks of those bits.
    """
    pivots = pivot_table(fp)
    n = len(fp)
    begin = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]])) if n else np.zeros(0, np.int64)
    size = np.diff(np.append(begin, n))
    out_a, out_b = [], []
    small = np.repeat(size <= SPLIT, size)
    left = np.repeat(begin + size, size) - np.arange(n) - 1  # members behind this one in its group
    step = 1
    while True:
        a = np.flatnonzero(small & (left >= step))
        if not len(a):
            break
        for c in range(0, len(a), 1 << 18):
            x = a[c : c + (1 << 18)]
            ok = near_pairs(fp, pivots, x, x + step, radius)
            out_a.append(x[ok])
            out_b.append(x[ok] + step)
        step += 1
    for s, m in zip(begin[size > SPLIT].tolist(), size[size > SPLIT].tolist(), strict=True):
        bits = [i for i in range(BITS) if int(free[s]) >> i & 1]
        rest = block_masks(bits, radius + 1)
        if len(rest) <= radius:
            # Too few free bits for blocks: members are within the radius of each other.
            out_a.append(np.full(m - 1, s))
            out_b.append(np.arange(s + 1, s + m))
            continue
        own = np.arange(s, s + m)
        for mask in rest:
            part = fp[own] & np.uint64(mask)
            by = np.argsort(part, kind="stable")
            a, b = links_within(fp[own][by], part[by], np.full(m, int(free[s]) & ~mask, np.uint64), radius)
            out_a.append(own[by][a])
            out_b.append(own[by][b])
    if not out_a:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    root = forest(n, np.concatenate(out_a), np.concatenate(out_b))
    child = np.flatnonzero(root != np.arange(n))
    return root[child], child


def block_keys(distinct: DataFrame, radius: int = RADIUS, hot: int | None = None) -> DataFrame:
    """(fp, mask, key): every fingerprint under every mask; keys with over `hot` of them are split by further blocks.

    Members of a hot key that are within the radius agree on one of radius + 1 blocks of the bits that are still free, so
    the split loses no link. A mask is a bounded number of values whatever the data.
    """
    hot = hot or HOT

    def under(frame: DataFrame, masks: list[int], old: int | None = None) -> DataFrame:
        more = F.explode(F.array(*(F.lit(_signed(m)) for m in masks)))
        out = frame.select("fp", more.alias("mask"))
        return out.select("fp", "mask", F.col("fp").bitwiseAND(F.col("mask")).alias("key"))

    keyed = under(distinct.select("fp"), key_masks(radius))
    done = None
    while True:
        heavy = keyed.groupBy("mask", "key").agg(F.count("*").alias("n")).filter(F.col("n") > hot).select("mask", "key").checkpoint()
        masks = [r["mask"] % 2**BITS for r in heavy.select("mask").distinct().collect()]
        #: Where too few bits are free for blocks, a key's members are few (at most 2**radius) and stay together.
        deeper = {m: [m | x for x in block_masks([i for i in range(BITS) if not m >> i & 1], radius + 1)] for m in masks if BITS - m.bit_count() > radius}
        if not deeper:
            return keyed if done is None else done.union(keyed)
        cold = keyed.join(heavy, ["mask", "key"], "left_anti").select("fp", "mask", "key")
        done = cold if done is None else done.union(cold)
        warm = keyed.join(heavy, ["mask", "key"], "left_semi").select("fp", "mask", "key")
        parts = [under(warm.filter(F.col("mask") == _signed(m)), new) for m, new in deeper.items()]
        keyed = parts[0]
        for x in parts[1:]:
            keyed = keyed.union(x)
        keyed = keyed.distinct().checkpoint()


def link_edges(distinct: DataFrame, radius: int = RADIUS, hot: int | None = None) -> DataFrame:
    """(u, v): edges between distinct fingerprints that connect exactly those within the radius. distinct: column fp."""

    def run(batches):
        own = list(batches)
        if not sum(b.num_rows for b in own):
            return
        t = pa.Table.from_batches(own)
        fp, mask, key = (longs(t.column(c)).view(np.uint64) for c in ("fp", "mask", "key"))
        by = np.lexsort((key, mask))
        fp, mask, key = fp[by], mask[by], key[by]
        group = np.cumsum(np.concatenate([[0], (mask[1:] != mask[:-1]) | (key[1:] != key[:-1])]))
        several = np.repeat(np.bincount(group) > 1, np.bincount(group))
        fp, mask, group = fp[several], mask[several], group[several]
        a, b = links_within(fp, group, ~mask, radius)
        pair = np.unique(np.sort(np.stack([fp[a].view(np.int64), fp[b].view(np.int64)], axis=1), axis=1), axis=0)
        yield pa.RecordBatch.from_arrays([pa.array(pair[:, 0]), pa.array(pair[:, 1])], ["u", "v"])
        del t, own, fp, pair
        release()

    return block_keys(distinct, radius, hot).repartition("mask", "key").mapInArrow(run, "u long, v long")


#: Edges (two numbers each) that one task may hold: 16 MB.
ONE_TASK = 1_000_000


def _solved(batches):
    """(node, root): the least node of each component, for every other node of it."""
    own = [b for b in batches if b.num_rows]
    if own:
        t = pa.Table.from_batches(own)
        u, v = longs(t.column("u")), longs(t.column("v"))
        nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
        root = forest(len(nodes), at[: len(u)], at[len(u) :])
        child = np.flatnonzero(root != np.arange(len(nodes)))
        yield pa.RecordBatch.from_arrays([pa.array(nodes[child]), pa.array(nodes[root[child]])], ["node", "root"])


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(node, root): every node of the edges (u, v) with a common representative of its component.

    Large-star: neighbours above a node move to its least neighbour; small-star: those below do. Rounds repeat until
    the edges stay as they are. Edges are cut from their lineage by checkpoint() into the shared folder. At most ONE_TASK edges
    are solved by one task instead: rounds over so few would only write many small files.
    """
    checkpoint_dir(edges.sparkSession)
    e = edges.filter("u <> v").select(F.least("u", "v").alias("u"), F.greatest("u", "v").alias("v")).distinct().checkpoint()
    if e.count() <= ONE_TASK:
        return e.coalesce(1).mapInArrow(_solved, "node long, root long").checkpoint()
    last = None
    for _ in range(most_rounds):
        both = e.select("u", "v").union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("m", "u").alias("m"))
        large = both.filter("v > u").join(low, "u").select(F.col("m").alias("u"), "v").filter("u <> v").distinct()
        # Edges now point from the lower to the higher node; small-star gathers what lies below each higher node.
        least = large.groupBy("v").agg(F.min("u").alias("m"))
        small = large.join(least, "v").select(F.col("m").alias("u"), F.explode(F.array("u", "v")).alias("v")).filter("u <> v").distinct()
        e = small.checkpoint()
        state = e.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("s")).head()
        if state == last:
            break
        last = state
    else:
        raise ArithmeticError("components did not settle")
    return e.select(F.col("v").alias("node"), F.col("u").alias("root"))


def near_duplicates(docs: DataFrame, shingle: int = 5, radius: int = RADIUS, id_col: str = "doc_id", text_col: str = "text", keep: list[str] | None = None) -> DataFrame:
    """id, the columns in keep, fingerprint (hex), component_id (least id that links reach) of every row."""
    checkpoint_dir(docs.sparkSession)
    prints = fingerprints(docs, shingle, id_col, text_col, keep).checkpoint()
    distinct = prints.groupBy("fp").agg(F.min(id_col).alias("low"))
    roots = components(link_edges(distinct.select("fp"), radius))
    classes = distinct.join(roots, distinct["fp"] == roots["node"], "left").select("fp", "low", F.coalesce("root", "fp").alias("root"))
    least = classes.groupBy("root").agg(F.min("low").alias("component_id"))
    of_fp = classes.join(least, "root").select("fp", "component_id")
    return prints.join(of_fp, "fp").select(id_col, *(keep or []), _hex(F.col("fp")).alias("fingerprint"), "component_id")


def _hex(c: Column) -> Column:
    return F.lower(F.lpad(F.hex(c), 16, "0"))


def _signed(m: int) -> int:
    return m - 2**64 if m >= 2**63 else m


def op6_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), shingle=3)
