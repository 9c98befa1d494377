"""Exact links between shingle sets that candidate components hold together.

Candidates only say which sets may belong together; here every pair of a candidate component is decided by the Jaccard index
of its sets, counted over an inverted index. A component of more than BIG sets is dealt out in blocks: first every block with
a few leaders of the component, which joins a family of near copies in one pass; then every set that is not yet in the
largest group of its component against all blocks. Between the two steps every pair of different groups meets, so none is lost.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import longs, ranges, release
from .simhash_dedup import components, forest

BIG = 1000
LEADERS = 8


def alike(inter, a, b, similarity: float):
    """Whether sets of a and b members that share so many have at least this Jaccard index."""
    return inter >= similarity * (a + b - inter) - 1e-9


class _Index:
    """Sets under every token; only the members asked for."""

    def __init__(self, tokens: np.ndarray, owner: np.ndarray, n_tokens: int):
        by = np.argsort(tokens, kind="stable")
        self.owner = owner[by]
        self.start = np.searchsorted(tokens[by], np.arange(n_tokens + 1))

    def shared(self, own: np.ndarray, n: int) -> np.ndarray:
        return np.bincount(self.owner[ranges(self.start[own], self.start[own + 1] - self.start[own])], minlength=n)


def exact_links(tokens: np.ndarray, size: np.ndarray, similarity: float, seeds: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
    """Edges (indices) that connect exactly the sets at the similarity; with seeds, exactly the seeds to all others.

    tokens: the members of all sets, one set after another.
    """
    n = len(size)
    kinds, tokens = np.unique(tokens, return_inverse=True)
    owner, begin = np.repeat(np.arange(n), size), np.cumsum(size) - size
    index = _Index(tokens, owner, len(kinds))
    out_a, out_b, held = [], [], 0
    if seeds is not None:
        for i in seeds.tolist():
            hit = np.flatnonzero(alike(index.shared(tokens[begin[i] : begin[i] + size[i]], n), size[i], size, similarity))
            out_a.append(np.full(len(hit), i))
            out_b.append(hit)
            held += len(hit)
            if held > 1 << 20:
                root = forest(n, np.concatenate(out_a), np.concatenate(out_b))
                out_a, out_b, held = [root], [np.arange(n)], 0
    else:
        #: A set that has been reached need not be found again; the index is made anew when half of it is such sets.
        fresh, indexed = np.ones(n, bool), n
        for s in range(n):
            if not fresh[s]:
                continue
            fresh[s] = False
            todo = [s]
            while todo:
                i = todo.pop()
                ok = alike(index.shared(tokens[begin[i] : begin[i] + size[i]], n), size[i], size, similarity) & fresh
                hit = np.flatnonzero(ok)
                fresh[hit] = False
                todo.extend(hit.tolist())
                out_a.append(np.full(len(hit), i))
                out_b.append(hit)
                left = int(fresh.sum())
                if left * 2 < indexed:
                    keep = fresh[owner]
                    index, indexed = _Index(tokens[keep], owner[keep], len(kinds)), left
    if not out_a:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    root = forest(n, np.concatenate(out_a), np.concatenate(out_b))
    child = np.flatnonzero(root != np.arange(n))
    return root[child], child


def _solve(dealt: DataFrame, similarity: float) -> DataFrame:
    """(u, v) from rows (g, node, seed, members): exact links within every g; where some are seeds, those of seeds."""

    def run(batches):
        own = [b for b in batches if b.num_rows]
        if not own:
            return
        t = pa.Table.from_batches(own)
        g, node, seed = longs(t.column("g")), longs(t.column("node")), longs(t.column("seed"))
        by = np.lexsort((-seed, node, g))
        #: A set may come as a seed and as a member of a block, or with several copies of its text.
        first = np.ones(len(by), bool)
        first[1:] = (g[by][1:] != g[by][:-1]) | (node[by][1:] != node[by][:-1])
        by = by[first]
        cut = np.flatnonzero(np.concatenate([[True], g[by][1:] != g[by][:-1], [True]]))
        members = t.column("members").combine_chunks()
        off, flat = members.offsets.to_numpy().astype(np.int64), members.values.to_numpy()
        for lo, hi in zip(cut[:-1].tolist(), cut[1:].tolist(), strict=True):
            rows = by[lo:hi]
            size = off[rows + 1] - off[rows]
            seeds = np.flatnonzero(seed[rows] == 1)
            a, b = exact_links(flat[ranges(off[rows], size)], size, similarity, seeds if len(seeds) else None)
            yield pa.RecordBatch.from_arrays([pa.array(node[rows][a]), pa.array(node[rows][b])], ["u", "v"])
        del t, own
        release()

    return dealt.select("g", "node", "seed", "members").repartition("g").mapInArrow(run, "u long, v long")


def verified(candidates: DataFrame, sets: DataFrame, similarity: float, big: int | None = None) -> DataFrame:
    """(u, v): edges that connect exactly those nodes of a candidate component (node, root) whose sets are similar enough.

    sets: (node, members) of every candidate.
    """
    big = big or BIG
    size = candidates.groupBy("root").agg(F.count("*").alias("n")).filter(F.col("n") > big)
    lowest = [F.min(F.struct(F.xxhash64("node", F.lit(i)), "node"))["node"].alias(f"l{i}") for i in range(LEADERS)]
    crowd = candidates.join(F.broadcast(size), "root").withColumn("blocks", F.ceil(F.col("n") / big).cast("int")).checkpoint()
    block = F.pmod(F.xxhash64("node", F.lit(-1)), F.col("blocks")).cast("long")
    large = bool(crowd.head(1))
    dealt = candidates.select(F.col("root").alias("g"), "node")
    if large:
        lead = crowd.groupBy("root").agg(F.first("blocks").alias("blocks"), *lowest)
        lead = lead.select("root", "blocks", F.explode(F.array_distinct(F.array(*(f"l{i}" for i in range(LEADERS))))).alias("node"))
        lead = lead.select("root", "node", F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks").cast("long") - 1)).alias("b"))
        spread = crowd.select("root", "node", block.alias("b")).union(lead)
        few = candidates.join(F.broadcast(size.select("root")), "root", "left_anti").select(F.col("root").alias("g"), "node")
        dealt = few.union(spread.select(F.xxhash64("root", "b").alias("g"), "node"))
    edges = _solve(dealt.join(sets, "node").withColumn("seed", F.lit(0).cast("long")), similarity).checkpoint()
    if not large:
        return edges
    groups = crowd.join(components(edges).withColumnRenamed("root", "own"), "node", "left").withColumn("own", F.coalesce("own", "node")).checkpoint()
    main = groups.groupBy("root", "own").agg(F.count("*").alias("m")).groupBy("root").agg(F.max(F.struct("m", "own"))["own"].alias("main"))
    rest = groups.join(F.broadcast(main), "root").filter("own <> main")
    parts = rest.groupBy("root").agg(F.ceil(F.count("*") / big).cast("int").alias("parts")).checkpoint()
    if not parts.head(1):
        return edges
    part = F.pmod(F.xxhash64("node", F.lit(-2)), F.col("parts")).cast("long")
    ask = rest.join(F.broadcast(parts), "root").select("root", "node", part.alias("r"), F.explode(F.sequence(F.lit(0).cast("long"), F.col("blocks").cast("long") - 1)).alias("b"), F.lit(1).cast("long").alias("seed"))
    told = groups.join(F.broadcast(parts), "root").select("root", "node", F.explode(F.sequence(F.lit(0).cast("long"), F.col("parts").cast("long") - 1)).alias("r"), block.alias("b"), F.lit(0).cast("long").alias("seed"))
    again = ask.unionByName(told).select(F.xxhash64("root", "r", "b", F.lit(1)).alias("g"), "node", "seed")
    return edges.union(_solve(again.join(sets, "node"), similarity))
