"""Substring dedup: words covered by a word window that also starts in a document with a smaller id are removed.

Within a bucket of fragments (see repeats.py) the suffixes that start at a word are split by prefixes of variable
length: a prefix shared by more suffixes than fit a part is lengthened word by word. Each part's suffix tree is built top
down, one word per level; nodes with one suffix are leaves and stop. The internal nodes at the depth of a window are
the repeats, and each gives the least id below it.

Words are runs between ASCII white space, unchanged. Edge cases: null and empty texts have 0 words; texts shorter than a
window keep all; rows with one id do not cover each other; rows without id are kept whole and cover none; extra columns
are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import NULL_ID, ranges, sha_hex, table
from .repeats import Group, Spec, Words, cover

MIN_WORDS = 13
GRAM_WORDS = 5
#: Suffixes in one part; it bounds memory, not what is found.
PART_SUFFIXES = 1 << 18


def prefix_parts(word: np.ndarray, at: np.ndarray, depth: int, most: int = PART_SUFFIXES) -> list[tuple[int, np.ndarray, np.ndarray]]:
    """(prefix length, suffixes, node of each) for groups of suffixes split by variable-length prefixes.

    Prefixes that share a part keep their own nodes; a prefix grows while more than `most` suffixes share it.
    """
    out: list[tuple[int, np.ndarray, np.ndarray]] = []
    todo = [(0, at, np.zeros(len(at), np.int64))]
    while todo:
        n, live, node = todo.pop()
        if n and (len(live) <= most or n == depth):
            out.append((n, live, node))
            continue
        live, node, size = _children(word, live, node, n)
        if not len(live):
            continue
        big = size[node] > most
        if n + 1 < depth:
            for k in np.unique(node[big]).tolist():
                some = node == k
                todo.append((n + 1, live[some], np.zeros(int(some.sum()), np.int64)))
            live, node = live[~big], node[~big]
        # Small prefixes are packed together, in order, up to the size of a part.
        count = np.bincount(node) if len(node) else np.zeros(0, np.int64)
        part = (np.cumsum(count) // max(1, most))[node] if len(node) else node
        for k in np.unique(part).tolist():
            some = part == k
            out.append((n + 1, live[some], node[some]))
    return out


def _children(word: np.ndarray, at: np.ndarray, node: np.ndarray, depth: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Nodes one word deeper; suffixes alone in theirs are leaves and drop out. word: dense ranks."""
    if not len(at):
        return at, node, np.zeros(0, np.int64)
    key = node * (int(word.max()) + 1) + word[at + depth]
    _, child, size = np.unique(key, return_inverse=True, return_counts=True)
    stay = size[child] > 1
    old, child = np.unique(child[stay], return_inverse=True)
    return at[stay], child, size[old]


def deep_nodes(word: np.ndarray, at: np.ndarray, depth: int, most: int = PART_SUFFIXES):
    """Yields (suffixes, node): the suffixes below internal nodes of the suffix tree at the given depth."""
    for n, live, node in prefix_parts(word, at, depth, most):
        while n < depth and len(live):
            live, node, _ = _children(word, live, node, n)
            n += 1
        if len(live):
            yield live, node


def least_ids(bodies: list[bytes], low: np.ndarray, anchor: np.ndarray, length: int = MIN_WORDS) -> list[np.ndarray]:
    """For every distinct fragment the least id of each of its windows."""
    buf, start, end, off = Words().read(bodies)
    count = np.diff(off) - length + 1
    out = [np.full(n, d, np.int64) for n, d in zip(count.tolist(), low.tolist(), strict=True)]
    _, back, n = np.unique(anchor, return_inverse=True, return_counts=True)
    rivals = n[back] > 1  # a lone fragment's windows are its own
    if not rivals.any():
        return out
    _, word = np.unique(Words().codes(buf, start, end), return_inverse=True)
    chosen = np.flatnonzero(rivals)
    at = ranges(off[:-1][chosen], count[chosen])
    frag = np.repeat(np.arange(len(bodies)), np.diff(off))
    least = low[frag].copy()
    for live, node in deep_nodes(word, at, length):
        best = np.full(int(node.max()) + 1, NULL_ID, np.int64)
        np.minimum.at(best, node, low[frag[live]])
        least[live] = best[node]
    for i in chosen.tolist():
        out[i] = least[off[i] : off[i] + count[i]]
    return out


def substring_dedup(docs: DataFrame, min_words: int = MIN_WORDS, with_text: bool = False) -> DataFrame:
    """doc_id, n_words, n_removed, kept_sha256 of every row; with_text adds the kept words as `kept`."""
    gram = max(1, min(GRAM_WORDS, min_words // 2))

    def report(g: Group, covered: np.ndarray) -> pa.Table:
        raw = g.buf.tobytes()
        n_words, removed, digest, kept = [], [], [], []
        for s, e in zip(g.off[:-1].tolist(), g.off[1:].tolist(), strict=True):
            gone = covered[s:e]
            n_words.append(e - s)
            removed.append(int(gone.sum()))
            if not gone.any():
                body = raw[g.start[s] : g.end[e - 1]] if e > s else b""
            else:
                stay = np.flatnonzero(~gone) + s
                body = b" ".join(raw[a:b] for a, b in zip(g.start[stay].tolist(), g.end[stay].tolist(), strict=True))
            digest.append(sha_hex(body))
            kept.append(body.decode("utf-8", "replace") if with_text else None)
        ids = pa.array([None if d == NULL_ID else d for d in g.ids.tolist()], pa.int64())
        cols = {"doc_id": ids, "n_words": pa.array(n_words, pa.int64()), "n_removed": pa.array(removed, pa.int64()), "kept_sha256": pa.array(digest, pa.string())}
        return pa.table(cols | ({"kept": pa.array(kept, pa.string())} if with_text else {}))

    def resolver(bodies, low, anchor):
        return least_ids(bodies, low, anchor, min_words)

    schema = "doc_id long, n_words long, n_removed long, kept_sha256 string" + (", kept string" if with_text else "")
    return cover(docs.select("doc_id", F.col("text")), Spec(Words(), min_words, gram), resolver, report, schema)


def op9_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup(table(spark, sf_dir, "documents"))


#: DuckDB: every window of words of every text by its hash, the least id of each, then the words that no such window covers.
OP9_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS rid, doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS w FROM documents),
x AS (SELECT rid, doc_id, p, md5_number(array_to_string(w[p : p + 12], ' ')) AS k FROM (SELECT rid, doc_id, w, unnest(generate_series(1, len(w) - 12)) AS p FROM d WHERE len(w) >= 13)),
l AS (SELECT k, min(doc_id) AS low FROM x GROUP BY k HAVING count(*) > 1),
c AS (SELECT DISTINCT rid, unnest(generate_series(p, p + 12)) AS i FROM x JOIN l USING (k) WHERE low < doc_id),
t AS (SELECT rid, doc_id, unnest(w) AS word, unnest(generate_series(1, len(w))) AS i FROM d WHERE len(w) > 0),
o AS (SELECT t.rid, count(c.i) AS gone, string_agg(CASE WHEN c.i IS NULL THEN word END, ' ' ORDER BY t.i) AS kept FROM t LEFT JOIN c ON c.rid = t.rid AND c.i = t.i GROUP BY t.rid)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(gone, 0)::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256 FROM d LEFT JOIN o USING (rid)
"""
