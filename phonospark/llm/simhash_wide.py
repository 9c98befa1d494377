"""SimHash near-dedup by similarity: the operator of simhash_dedup.py for texts that share 80 % of their shingles.

64 bits and three of them apart find only almost equal texts. Here texts are sets of shingles, and those whose Jaccard index
is at the limit or above are linked:

* Keys: in any order of all shingles, two such sets share one of their first n - ceil(limit * n) + 1 shingles. Sets meet
  under these, so none is lost. Shingles that a sample shows to be common come last in the order; that saves work only.
* Filter: a fingerprint of WIDE bits over the set estimates the angle between two sets. Within a key the pivot table
  discards pairs by their largest coordinate difference, then bits over SLACK standard deviations beyond the limit. Sets of
  at most SMALL shingles, where the estimate is rough, are compared by size only.
* A key with more than HOT sets is not searched: all its sets stay candidates of each other, which loses none either. A sample
  of the sets names the keys that may be that hot; these are counted and kept from meeting in one task. Others that turn out to
  be over HOT are treated alike where they meet, so the links do not depend on the sample.
* Verification: set_links.py decides the pairs of every component of candidates by their exact Jaccard index.

Components of the verified links are those of simhash_dedup.py. Edge cases are those of simhash_dedup.py; texts without words
are one group.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import set_links
from .common import checkpoint_dir, longs, mixed, release, slices
from .simhash_dedup import components, forest, shingle_hashes

WORDS = 2
WIDE = 64 * WORDS
SIMILARITY = 0.8
#: Standard deviations that the estimate may err on the side of finding a pair.
SLACK = 5
SMALL = 16
HOT = 2048
#: One text in SAMPLE is read for the common shingles; those of at least COMMON texts of the sample come last, MOST at most.
SAMPLE, COMMON, MOST = 32, 8, 200_000
#: Keys (8 bytes each) that may be broadcast; more are joined.
BROADCAST_KEYS = 1_000_000
#: Names under one of the sieve's words; it has at most BROADCAST_KEYS words of 16 bytes.
SIEVE_LOAD = 6
PIVOTS = np.random.default_rng(65).integers(0, 2**63, (8, WORDS), dtype=np.uint64)
COLS = [f"w{i}" for i in range(WORDS)]


def bit_gap(similarity: float) -> float:
    """Expected share of differing bits of two equally large sets with this Jaccard index."""
    return math.acos(2 * similarity / (1 + similarity)) / math.pi


def radius_of(similarity: float) -> int:
    p = bit_gap(similarity)
    return int(WIDE * p + SLACK * math.sqrt(WIDE * p * (1 - p)))


def shingle_set(text: str | None, shingle: int) -> np.ndarray:
    """The hashes of a text's shingles, ascending."""
    return np.unique(np.concatenate([np.zeros(0, np.uint64), *shingle_hashes(text.encode("utf-8", "surrogatepass") if text else b"", shingle)]))


def wide_fingerprint(h: np.ndarray) -> np.ndarray:
    """WORDS numbers of 64 bits over a shingle set; zero for an empty one."""
    out = np.zeros(WORDS, np.uint64)
    if not len(h):
        return out
    for j in range(WORDS):
        half = np.zeros(64, np.int64)
        for at in range(0, len(h), 1 << 15):
            part = mixed(h[at : at + (1 << 15)] + np.uint64((0x9E3779B97F4A7C15 * (j + 1)) % 2**64))
            half += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1).sum(axis=0, dtype=np.int64)
        out[j] = np.packbits(half * 2 > len(h)).view(np.uint64)[0]
    return out


def set_name(h: np.ndarray) -> int:
    """One number for a shingle set."""
    return int(mixed(np.array([mixed(h).sum(dtype=np.uint64) + np.uint64(len(h))], np.uint64)).view(np.int64)[0])


def prefix(h: np.ndarray, similarity: float, common: np.ndarray) -> np.ndarray:
    """The shingles of a set of which a similar set shares one: the first in the order of `common` (rarest first), others before."""
    if not len(h):
        return h
    keep = len(h) - math.ceil(similarity * len(h) - 1e-9) + 1
    place = np.zeros(len(h), np.int64)
    if len(common):
        by = np.argsort(common)
        at = np.minimum(np.searchsorted(common[by], h), len(common) - 1)
        place = np.where(common[by][at] == h, by[at] + 1, 0)
    return h[np.lexsort((h, place))[:keep]]


def common_shingles(docs: DataFrame, shingle: int, text_col: str = "text") -> np.ndarray:
    """Shingles that are frequent in a sample of the texts, rarest first."""

    def run(batches):
        for b in slices(batches, text_col):
            for t in b.column(text_col).to_pylist():
                yield pa.RecordBatch.from_arrays([pa.array(shingle_set(t, shingle).view(np.int64))], ["h"])

    some = docs.select(text_col).filter(F.pmod(F.xxhash64(text_col, F.lit(5)), F.lit(SAMPLE)) == 0).distinct()
    n = some.mapInArrow(run, "h long").groupBy("h").agg(F.count("*").alias("n")).filter(F.col("n") >= COMMON)
    rows = n.orderBy(F.desc("n"), "h").limit(MOST).collect()
    return np.array([r.h for r in reversed(rows)], np.int64).view(np.uint64)


def _links(fp: np.ndarray, size: np.ndarray, group: np.ndarray, radius: int, similarity: float) -> tuple[np.ndarray, np.ndarray]:
    """Edges (indices) that connect whatever may be similar in equal groups (sorted ascending)."""
    n = len(fp)
    pivot = np.bitwise_count(fp[:, None, :] ^ PIVOTS[None]).sum(axis=2, dtype=np.int16)
    begin = np.flatnonzero(np.concatenate([[True], group[1:] != group[:-1]])) if n else np.zeros(0, np.int64)
    count = np.diff(np.append(begin, n))
    left = np.repeat(begin + count, count) - np.arange(n) - 1
    root = np.arange(n)
    step = 1
    live = np.flatnonzero(left >= step)
    while len(live):
        kept_a = []
        for c in range(0, len(live), 1 << 17):
            a = live[c : c + (1 << 17)]
            b = a + step
            low, high = np.minimum(size[a], size[b]), np.maximum(size[a], size[b])
            open_ = (root[a] != root[b]) & (low >= similarity * high - 1e-9)
            a, b, tiny = a[open_], b[open_], high[open_] <= SMALL
            near = tiny | (np.abs(pivot[a] - pivot[b]).max(axis=1) <= radius)
            a, b, tiny = a[near], b[near], tiny[near]
            near = tiny | (np.bitwise_count(fp[a] ^ fp[b]).sum(axis=1, dtype=np.int64) <= radius)
            kept_a.append(a[near])
        a = np.concatenate(kept_a)
        if len(a):
            root = forest(n, np.concatenate([a, np.arange(n)]), np.concatenate([a + step, root]))
        step += 1
        live = live[left[live] >= step]
    child = np.flatnonzero(root != np.arange(n))
    return root[child], child


def _sent(keys: DataFrame) -> DataFrame:
    """Keys (checkpointed) for a join: broadcast where they are few."""
    return F.broadcast(keys) if keys.count() <= BROADCAST_KEYS else keys


def candidate_edges(distinct: DataFrame, similarity: float = SIMILARITY, hot: int | None = None) -> DataFrame:
    """(u, v): edges that connect at least all similar sets. distinct: node, n (members), keys, w0.. of every set."""
    hot, radius = hot or HOT, radius_of(similarity)
    keyed = distinct.select(F.explode("keys").alias("key"), "node", "n", *COLS)
    some = keyed.filter(F.pmod(F.xxhash64("node", F.lit(9)), F.lit(SAMPLE)) == 0).groupBy("key").agg(F.count("*").alias("many"))
    often = some.filter(F.col("many") >= max(1, hot // (2 * SAMPLE))).select("key").checkpoint()
    star = None
    if often.head(1):
        counted = keyed.select("key", "node").join(_sent(often), "key").groupBy("key").agg(F.count("*").alias("many"), F.min("node").alias("lead"))
        heavy = _sent(counted.filter(F.col("many") > hot).select("key", "lead").checkpoint())
        star = keyed.select("key", "node").join(heavy, "key").select(F.col("lead").alias("u"), F.col("node").alias("v"))
        keyed = keyed.join(heavy, "key", "left_anti")

    def run(batches):
        own = [b for b in batches if b.num_rows]
        if not own:
            return
        t = pa.Table.from_batches(own)
        key = longs(t.column("key"))
        by = np.argsort(key, kind="stable")
        key = key[by]
        group = np.cumsum(np.concatenate([[0], key[1:] != key[:-1]]))
        many = np.bincount(group)[group]
        crowd = many > hot
        lead = np.full(int(group[-1]) + 1, np.iinfo(np.int64).max)
        led, told = group[crowd], longs(t.column("node"))[by[crowd]]
        np.minimum.at(lead, led, told)
        several = (many > 1) & ~crowd
        by, group = by[several], group[several]
        node, size = longs(t.column("node"))[by], longs(t.column("n"))[by]
        fp = np.stack([longs(t.column(c))[by] for c in COLS], axis=1).view(np.uint64)
        a, b = _links(fp, size, group, radius, similarity)
        ends = np.stack([np.concatenate([node[a], lead[led]]), np.concatenate([node[b], told])], axis=1)
        pair = np.unique(np.sort(ends, axis=1), axis=0)
        yield pa.RecordBatch.from_arrays([pa.array(pair[:, 0]), pa.array(pair[:, 1])], ["u", "v"])
        del t, own, fp, pair
        release()

    near = keyed.select("key", "node", "n", *COLS).repartition("key").mapInArrow(run, "u long, v long")
    return near if star is None else near.union(star)


def _row_name(id_col: str, text_col: str) -> list:
    """Two numbers that rows share only if they have one id and one text."""
    return [F.xxhash64(F.col(id_col).isNull(), id_col, text_col).alias("_k1"), F.xxhash64(F.lit(7), text_col, id_col).alias("_k2")]


def _sieve(rows: DataFrame, names: DataFrame) -> DataFrame:
    """rows with _maybe, false only where the name (_k1, _k2) of a row is none of names (distinct): a Bloom filter of 64-bit words.

    Texts that cannot be meant need then not be shuffled. With more names than the words hold every row may be meant.
    """
    words = names.count() // SIEVE_LOAD + 1
    if words > BROADCAST_KEYS:
        return rows.withColumn("_maybe", F.lit(True))
    word = F.pmod("_k1", F.lit(words))
    bits = F.expr(" | ".join(f"shiftleft(1L, cast(shiftright(_k2, {6 * i}) & 63L as int))" for i in range(3)))
    table = names.groupBy(word.alias("_word")).agg(F.bit_or(bits).alias("_bits"))
    hit = F.coalesce(F.col("_bits").bitwiseAND(bits) == bits, F.lit(False))
    return rows.join(F.broadcast(table), word == F.col("_word"), "left").withColumn("_maybe", hit).drop("_word", "_bits")


def set_groups(docs: DataFrame, shingle: int = 5, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, _k1, _k2 (names of id and text) and group of every row: the group is one for all that chains of similar texts reach."""
    checkpoint_dir(docs.sparkSession)
    common = docs.sparkSession.sparkContext.broadcast(common_shingles(docs, shingle, text_col))

    def run(batches):
        for b in slices(batches, text_col):
            sets = [shingle_set(t, shingle) for t in b.column(text_col).to_pylist()]
            fp = np.array([wide_fingerprint(h) for h in sets], np.uint64)
            keys = [prefix(h, similarity, common.value).view(np.int64) for h in sets]
            off = np.concatenate([[0], np.cumsum([len(k) for k in keys])]).astype(np.int32)
            yield pa.RecordBatch.from_arrays(
                [b.column(id_col), b.column("_k1"), b.column("_k2"), pa.array([set_name(h) for h in sets], pa.int64()), pa.array([len(h) for h in sets], pa.int64()), pa.ListArray.from_arrays(pa.array(off), pa.array(np.concatenate(keys))), *(pa.array(np.ascontiguousarray(fp[:, j]).view(np.int64)) for j in range(WORDS))],
                [id_col, "_k1", "_k2", "node", "n", "keys", *COLS],
            )

    def members(batches):
        for b in slices(batches, text_col):
            sets = [shingle_set(t, shingle) for t in b.column(text_col).to_pylist()]
            off = np.concatenate([[0], np.cumsum([len(h) for h in sets])]).astype(np.int32)
            yield pa.RecordBatch.from_arrays([b.column("node"), pa.ListArray.from_arrays(pa.array(off), pa.array(np.concatenate(sets).view(np.int64)))], ["node", "members"])

    kind = docs.schema[id_col].dataType.simpleString()
    named = docs.select(id_col, text_col, *_row_name(id_col, text_col))
    prints = named.mapInArrow(run, f"`{id_col}` {kind}, _k1 long, _k2 long, node long, n long, keys array<long>, " + ", ".join(f"{c} long" for c in COLS)).checkpoint()
    #: A set is taken from one of its rows; others with its words need not be sent.
    row = F.min(F.struct("_k1", "_k2", "n", "keys", *COLS)).alias("row")
    distinct = prints.groupBy("node").agg(row).select("node", "row.*").checkpoint()
    near = components(candidate_edges(distinct, similarity))
    candidates = near.union(near.select("root", "root").distinct()).checkpoint()
    wanted = distinct.select("node", "_k1", "_k2").join(candidates, "node").select("node", "_k1", "_k2").checkpoint()
    texts = _sieve(named.select(text_col, "_k1", "_k2"), wanted).filter("_maybe").join(wanted, ["_k1", "_k2"]).select("node", text_col)
    sets = texts.mapInArrow(members, "node long, members array<long>").checkpoint()
    roots = components(set_links.verified(candidates, sets, similarity))
    return prints.select(id_col, "_k1", "_k2", "node").join(roots, "node", "left").select(id_col, "_k1", "_k2", F.coalesce("root", "node").alias("group"))


def similar_groups(docs: DataFrame, shingle: int = 5, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, component_id of every row: the least id that chains of similar texts reach."""
    found = set_groups(docs, shingle, similarity, id_col, text_col).checkpoint()
    least = found.groupBy("group").agg(F.min(id_col).alias("component_id"))
    return found.join(least, "group").select(id_col, "component_id")


def one_of_each(docs: DataFrame, shingle: int = 5, similarity: float = SIMILARITY, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of docs, all columns, with one document of each group: that with the least id (one of its rows, if it repeats).

    Rows are told apart by id and text, so an id (or none) that several rows share removes no other text. Groups in which no
    row has an id keep one row.
    """
    found = set_groups(docs, shingle, similarity, id_col, text_col).checkpoint()
    rank = F.struct(F.col(id_col).isNull().alias("none"), F.col(id_col).alias("id"), "_k1", "_k2")
    stay = found.groupBy("group").agg(F.min(rank).alias("r")).select("r._k1", "r._k2")
    gone = found.select("_k1", "_k2").join(stay, ["_k1", "_k2"], "left_anti").distinct().checkpoint()
    repeated = found.groupBy("_k1", "_k2").agg(F.count("*").alias("n")).filter("n > 1").select("_k1", "_k2")
    #: Only rows that may go are shuffled; the others stay where they are.
    mine = _sieve(docs.select("*", *_row_name(id_col, text_col)), gone.union(repeated).distinct().checkpoint())
    rest = mine.filter("_maybe").join(gone, ["_k1", "_k2"], "left_anti").dropDuplicates(["_k1", "_k2"])
    return mine.filter("NOT _maybe").select(*docs.columns).union(rest.select(*docs.columns))
