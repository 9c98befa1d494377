"""Helpers shared by the training-data operators.

Text columns travel as Arrow; the numpy code works on the concatenated UTF-8 buffer of a batch and its
offsets, so no Python object is made per document unless an operator needs one.
"""

from __future__ import annotations

import contextlib
import ctypes
import hashlib
import uuid
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession

from ..sources.io import shared_root
from ..sources.tables import spread

#: Bytes of text that one numpy pass works on; it bounds the memory of a worker, not what is processed.
BLOCK_BYTES = 4 << 20
NULL_ID = np.iinfo(np.int64).max


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; one in fewer files than there are cores is dealt over them."""
    return spread(spark.read.parquet(f"{sf_dir}/{name}.parquet"))


def partitions(spark: SparkSession) -> int:
    return max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))


def shared_path(spark: SparkSession, name: str) -> str:
    """A fresh path under the checkpoint folder that driver and executors share."""
    root = checkpoint_dir(spark)
    return f"{root.rstrip('/')}/{name}-{uuid.uuid4().hex}"


def checkpoint_dir(spark: SparkSession) -> str:
    """spark.checkpoint.dir as the session names it; a temporary folder only where it is unset on one machine (tests)."""
    sc = spark.sparkContext
    root = shared_root(spark)
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(root)
    return root


def flat(col) -> tuple[np.ndarray, np.ndarray]:
    """(bytes, offsets) of a string or binary Arrow column; null counts as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks() if col.num_chunks != 1 else col.chunk(0)
    if not len(col):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64)
    if col.null_count:
        col = pc.fill_null(col, b"" if pa.types.is_binary(col.type) or pa.types.is_large_binary(col.type) else "")
    wide = pa.types.is_large_string(col.type) or pa.types.is_large_binary(col.type)
    _, off, data = col.buffers()
    off = np.frombuffer(off, np.int64 if wide else np.int32)[col.offset : col.offset + len(col) + 1].astype(np.int64)
    data = np.frombuffer(data, np.uint8) if data is not None else np.zeros(0, np.uint8)
    return data[off[0] : off[-1]], off - off[0]


def longs(col) -> np.ndarray:
    """An int64 column as numpy; null becomes NULL_ID."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    return pc.fill_null(col.cast(pa.int64()), int(NULL_ID)).to_numpy(zero_copy_only=False)


def slices(batches: Iterator[pa.RecordBatch], text: str = "text", most: int = BLOCK_BYTES) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of about `most` bytes of text (a longer text stands alone)."""
    for batch in batches:
        if not batch.num_rows:
            continue
        _, off = flat(batch.column(text))
        at = 0
        while at < batch.num_rows:
            end = max(at + 1, int(np.searchsorted(off, off[at] + most, side="right")) - 1)
            yield batch.slice(at, end - at)
            at = end
            release()


def release() -> None:
    """Gives freed memory back to the system: workers live on between tasks, beside others."""
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # not every C library can
        ctypes.CDLL(None).malloc_trim(0)


def ranges(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """start, start+1, .. for every start, each as long as its count."""
    total = int(counts.sum())
    if not total:
        return np.zeros(0, np.int64)
    out = np.ones(total, np.int64)
    keep = counts > 0
    s, c = starts[keep].astype(np.int64), counts[keep].astype(np.int64)
    at = np.zeros(len(c), np.int64)
    np.cumsum(c[:-1], out=at[1:])
    out[at] = s
    out[at[1:]] -= s[:-1] + c[:-1] - 1
    return np.cumsum(out)


def sha_hex(data) -> str:
    return hashlib.sha256(data).hexdigest()


#: Odd 64-bit values for the 256 byte values; any fixed draw serves.
BYTE_CODES = np.random.default_rng(20240501).integers(0, 2**63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
BASES = (0x9E3779B97F4A7C15, 0xD6E8FEB86659FD93, 0xA0761D6478BD642F)


def mixed(h: np.ndarray) -> np.ndarray:
    """Finaliser that spreads every bit of a polynomial hash over the word."""
    h = h ^ (h >> np.uint64(31))
    h = h * np.uint64(0xBF58476D1CE4E5B9)
    h = h ^ (h >> np.uint64(29))
    h = h * np.uint64(0x94D049BB133111EB)
    return h ^ (h >> np.uint64(32))


def gram_hash(codes: np.ndarray, k: int, base: int = BASES[0]) -> np.ndarray:
    """Polynomial hash of the k codes from every start, by doubling: O(n log k) vector steps."""
    if len(codes) < k:
        return np.zeros(0, np.uint64)
    done, out = 0, None
    cur, width, power = codes, 1, np.uint64(base)
    while True:
        if k & width:
            if out is None:
                out, done = cur, width
            else:
                n = len(codes) - done - width + 1
                out = out[:n] * power + cur[done : done + n]
                done += width
        if done == k:
            return out[: len(codes) - k + 1]
        n = len(codes) - 2 * width + 1
        with np.errstate(over="ignore"):
            cur, power = cur[:n] * power + cur[width : width + n], power * power
        width *= 2


def sliding_min(h: np.ndarray, w: int) -> np.ndarray:
    """Minimum of w consecutive values from every start."""
    if len(h) < w:
        return h[:0]
    cur, width = h, 1
    while width * 2 <= w:
        cur, width = np.minimum(cur[:-width], cur[width:]), width * 2
    if width < w:
        n = len(h) - w + 1
        cur = np.minimum(cur[:n], cur[w - width : w - width + n])
    return cur


class Prefix:
    """Prefix polynomial hashes modulo 2**64 over bytes: any span's hash from two entries."""

    def __init__(self, data: np.ndarray, base: int = BASES[0]):
        n = len(data)
        b = np.uint64(base)
        inverse = np.uint64(pow(base, -1, 1 << 64))
        self.up = powers(b, n + 1)
        down = powers(inverse, n)
        self.sums = np.zeros(n + 1, np.uint64)
        np.cumsum(BYTE_CODES[data] * down, out=self.sums[1:])

    def span(self, start: np.ndarray, end: np.ndarray) -> np.ndarray:
        """Hash of bytes [start, end): equal bytes give equal values wherever they stand."""
        return (self.sums[end] - self.sums[start]) * self.up[start]


def powers(b: np.uint64, n: int) -> np.ndarray:
    out = np.ones(max(n, 1), np.uint64)
    if n > 1:
        out[1:] = b
        with np.errstate(over="ignore"):
            np.multiply.accumulate(out, out=out)
    return out[:n] if n else out[:0]
