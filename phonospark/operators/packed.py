"""The trigram model as arrays: counted from text without a row for a syllable, kept in parts, and asked by part.

A part holds the trigrams whose first two syllables hash to it, and those pairs with their counts, so a part answers for both.
Forms of at most LONGEST letters are numbers of six bits a letter; longer ones, which no lattice holds, are known by a digest of 62
bits and are counted like all others.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import latin as la
from . import letters as le
from .letters import END, START

#: Follows every end mark, so that the pairs that end a sentence are counted as pairs too.
FIN = END + 1
DIGEST = 1 << 62
#: Characters of text worked on together; bounds the memory of a worker, not what is read.
PIECE_CHARS = 4_000_000
BLOB = "p int, h1 binary, h2 binary, w binary, n binary"
STORE = BLOB + ", x binary, y binary, pn binary, n3 binary, t3 binary"


def digest(form: str) -> int:
    return DIGEST | int.from_bytes(hashlib.blake2b(form.encode(), digest_size=8).digest(), "little") >> 2


def keys_of(forms: pa.Array) -> np.ndarray:
    """Numbers of forms and marks of any length."""
    out = le.pack(forms)
    for i in np.flatnonzero(out < 0).tolist():
        out[i] = digest(forms[i].as_py())
    return out


def part_of(h1: np.ndarray, h2: np.ndarray, parts: int) -> np.ndarray:
    h = h1.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + h2.astype(np.uint64) * np.uint64(0xC2B2AE3D27D4EB4F)
    h = (h ^ (h >> np.uint64(32))) * np.uint64(0xD6E8FEB86659FD93)
    return ((h ^ (h >> np.uint64(32))) % np.uint64(parts)).astype(np.int64)


def summed(keys: list[np.ndarray], values: list[np.ndarray]) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """Distinct rows of the keys, ascending, and the sums of the values over them."""
    by = np.lexsort(keys[::-1])
    keys = [k[by] for k in keys]
    new = np.zeros(len(by), bool)
    new[:1] = True
    for k in keys:
        new[1:] |= k[1:] != k[:-1]
    first = np.flatnonzero(new)
    return [k[first] for k in keys], [np.add.reduceat(v[by], first) if len(first) else v for v in values]


def cuts_of(points: np.ndarray, codes: np.ndarray) -> tuple[np.ndarray, ...]:
    """(begin and size of every syllable, the word it is in, begin and end of every word) of a text that ends with no letter; as
    latin.words and latin.syllables cut."""
    letter, vowel = codes > 0, le.VOWEL[codes]
    before = np.concatenate([[False], letter[:-1]])
    opens = letter & ~before
    begin = np.flatnonzero(opens)
    if not len(begin):
        return (begin,) * 5
    end = np.flatnonzero(before & ~letter)
    told = np.concatenate([[0], np.cumsum(vowel, dtype=np.int64)])
    onset = np.flatnonzero(letter[:-1] & ~vowel[:-1] & vowel[1:])
    word = np.searchsorted(begin, onset, "right") - 1
    onset = onset[told[onset] > told[begin[word]]]
    opens[onset] = True
    at = np.flatnonzero(opens)
    stop = np.append(at[1:], end[-1])
    word = np.searchsorted(begin, at, "right") - 1
    return at, np.minimum(stop, end[word]) - at, word, begin, end


def syllables_of(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """(number of every syllable, whether it is the first of a chunk) of lower-case texts; chunks are those of latin.chunks."""
    whole = "\n".join(texts) + "\n"
    points = np.frombuffer(whole.encode("utf-32-le", "replace"), np.uint32)
    codes = le.CODE[points]
    at, size, word, begin, end = cuts_of(points, codes)
    if not len(at):
        return np.zeros(0, np.int64), np.zeros(0, bool)
    key = np.zeros(len(at), np.int64)
    for k in range(la.LONGEST):
        live = size > k
        key[live] = (key[live] << 6) | codes[at[live] + k]
    for i in np.flatnonzero(size > la.LONGEST).tolist():
        key[i] = digest(points[at[i] : at[i] + size[i]].tobytes().decode("utf-32-le"))
    head = np.ones(len(begin), bool)
    head[1:] = (begin[1:] - end[:-1] != 1) | (points[end[:-1]] != 32)
    return key, head[word] & (at == begin[word])


def contexts_of(words: list[str]) -> tuple[pa.Array, np.ndarray, np.ndarray]:
    """(names, (prev, cur, nxt) of every syllable of the words as codes of them, its word); edge marks outside a word."""
    whole = "\n".join(words) + "\n"
    points = np.frombuffer(whole.encode("utf-32-le", "replace"), np.uint32)
    at, size, word, _, _ = cuts_of(points, le.CODE[points])
    forms = pa.array([la.EDGE, *(whole[b : b + n] for b, n in zip(at.tolist(), size.tolist(), strict=True))], pa.string()).dictionary_encode()
    code = forms.indices.to_numpy(zero_copy_only=False).astype(np.int64)[1:]
    inner = word[1:] == word[:-1]
    prev, nxt = np.zeros_like(code), np.zeros_like(code)
    prev[1:], nxt[:-1] = np.where(inner, code[:-1], 0), np.where(inner, code[1:], 0)
    return forms.dictionary, np.stack([prev, code, nxt]), word


def contexts_in(words: DataFrame) -> DataFrame:
    """(prev, cur, nxt, lang, n): the syllables of words (word, lang) in their words, counted before they are rows."""

    def count(batches):
        for batch in batches:
            if not batch.num_rows:
                continue
            names, code, word = contexts_of(batch.column(0).to_pylist())
            lang = batch.column(1).dictionary_encode()
            spoken = np.append(-1, np.arange(len(lang.dictionary)))[lang.indices.fill_null(-1).to_numpy(zero_copy_only=False) + 1]
            keys, (n,) = summed([*code, spoken[word]], [np.ones(len(word), np.int64)])
            tongue = lang.dictionary.take(pa.array(keys[3], mask=keys[3] < 0))
            yield pa.RecordBatch.from_arrays([*(names.take(pa.array(k)) for k in keys[:3]), tongue, pa.array(n)], ["prev", "cur", "nxt", "lang", "n"])

    return words.select("word", "lang").mapInArrow(count, "prev string, cur string, nxt string, lang string, n long")


def trigrams_of(texts: list[str]) -> tuple[list[np.ndarray], np.ndarray]:
    """([h1, h2, w], n) of texts, the mark FIN after every end mark."""
    key, head = syllables_of(texts)
    first = np.flatnonzero(head)
    chunk = np.cumsum(head) - 1
    flat = np.empty(len(key) + 4 * len(first), np.int64)
    flat[np.arange(len(key)) + 4 * chunk + 2] = key
    start = first + 4 * np.arange(len(first))
    stop = np.append(start[1:], len(flat))
    flat[start], flat[start + 1], flat[stop - 2], flat[stop - 1] = START, START, END, FIN
    names, code = np.unique(flat, return_inverse=True)
    wide = len(names)
    i = np.flatnonzero(flat != FIN)
    i = i[flat[i] != END]
    if wide >= 1 << 21:
        grams, (n,) = summed([flat[i], flat[i + 1], flat[i + 2]], [np.ones(len(i), np.int64)])
        return grams, n
    grams, n = np.unique((code[i] * wide + code[i + 1]) * wide + code[i + 2], return_counts=True)
    return [names[grams // wide // wide], names[grams // wide % wide], names[grams % wide]], n.astype(np.int64)


def blobs(grams: list[np.ndarray], n: np.ndarray, parts: int) -> pa.RecordBatch:
    p = part_of(grams[0], grams[1], parts)
    by = np.argsort(p, kind="stable")
    cut = np.searchsorted(p[by], np.arange(parts + 1))
    own = np.flatnonzero(np.diff(cut))
    cols = [[x[by[cut[k] : cut[k + 1]]].tobytes() for k in own] for x in (*grams, n)]
    return pa.RecordBatch.from_arrays([pa.array(own, pa.int32()), *(pa.array(c, pa.binary()) for c in cols)], ["p", "h1", "h2", "w", "n"])


def joined(col) -> np.ndarray:
    return np.frombuffer(b"".join(col.to_pylist()), np.int64)


def merged(made: DataFrame) -> DataFrame:
    """STORE of BLOB rows: one row for a part, its trigrams and pairs ascending."""

    def merge(t: pa.Table) -> pa.Table:
        grams, (n,) = summed([joined(t.column(c)) for c in ("h1", "h2", "w")], [joined(t.column("n"))])
        real = (grams[2] != FIN).astype(np.int64)
        (x, y), (pn, n3, t3) = summed(grams[:2], [n, n * real, real])
        keep = grams[2] != FIN
        cols = [*(g[keep] for g in grams), n[keep], x, y, pn, n3, t3]
        return pa.table([pa.array([t.column("p")[0].as_py()], pa.int32()), *(pa.array([c.tobytes()], pa.binary()) for c in cols)], ["p", "h1", "h2", "w", "n", "x", "y", "pn", "n3", "t3"])

    return made.groupBy("p").applyInArrow(merge, STORE)


def parts_of(spark) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def pieces(batches):
    """Texts of the first column in lists of about PIECE_CHARS."""
    held, chars = [], 0
    for batch in batches:
        for text in batch.column(0).to_pylist():
            held.append(text)
            chars += len(text)
            if chars >= PIECE_CHARS:
                yield held
                held, chars = [], 0
    if held:
        yield held


def lower(docs: DataFrame) -> DataFrame:
    return docs.select(F.lower(F.coalesce("text", F.lit(""))).alias("text"))


def store_of_text(docs: DataFrame) -> DataFrame:
    """STORE of documents (text); equal chunks count as often as they stand."""
    parts = parts_of(docs.sparkSession)

    def count(batches):
        for texts in pieces(batches):
            yield blobs(*trigrams_of(texts), parts)

    return merged(lower(docs).mapInArrow(count, BLOB))


def neighbours_of(texts: list[str]) -> tuple[list[np.ndarray], list[np.ndarray]]:
    """([x, y], [n_adj, n_skip]) of texts: next to each other in a chunk, and with one syllable between."""
    key, head = syllables_of(texts)
    near = np.flatnonzero(~head[1:])
    far = np.flatnonzero(~head[1:-1] & ~head[2:])
    x, y = np.concatenate([key[near], key[far]]), np.concatenate([key[near + 1], key[far + 2]])
    is_near = np.repeat(np.array([1, 0]), [len(near), len(far)])
    return summed([x, y], [is_near, 1 - is_near])


def neighbours_of_text(docs: DataFrame) -> DataFrame:
    """(x, y, n_adj, n_skip) of documents (text), as collocation.pair_counts has them, for forms of at most LONGEST letters."""
    parts = parts_of(docs.sparkSession)

    def count(batches):
        for texts in pieces(batches):
            (x, y), (near, far) = neighbours_of(texts)
            short = (x < DIGEST) & (y < DIGEST)
            b = blobs([x[short], y[short], near[short]], far[short], parts)
            yield pa.RecordBatch.from_arrays(b.columns, ["p", "x", "y", "a", "s"])

    def merge(t: pa.Table) -> pa.Table:
        (x, y), (near, far) = summed([joined(t.column(c)) for c in "xy"], [joined(t.column(c)) for c in "as"])
        return pa.table([le.unpack(x), le.unpack(y), pa.array(near), pa.array(far)], ["x", "y", "n_adj", "n_skip"])

    made = lower(docs).mapInArrow(count, "p int, x binary, y binary, a binary, s binary")
    return made.groupBy("p").applyInArrow(merge, "x string, y string, n_adj long, n_skip long")


def store_of_rows(tri: DataFrame) -> DataFrame:
    """STORE of counted trigrams (h1, h2, w, n) of strings."""
    parts = parts_of(tri.sparkSession)

    def count(batches):
        for batch in batches:
            grams, n = [keys_of(batch.column(c)) for c in ("h1", "h2", "w")], batch.column("n").to_numpy(zero_copy_only=False).astype(np.int64)
            last = np.flatnonzero(grams[2] == END)
            more = [grams[1][last], grams[2][last], np.full(len(last), FIN, np.int64)]
            yield blobs([np.concatenate(x) for x in zip(grams, more, strict=True)], np.concatenate([n, n[last]]), parts)

    return merged(tri.select("h1", "h2", "w", "n").mapInArrow(count, BLOB))


def forms_of(store: DataFrame) -> DataFrame:
    """(form, n1, n2, t2): count as a token, and count and followers as a history."""

    def sums(batches):
        for batch in batches:
            for i in range(batch.num_rows):
                x, y, n = (np.frombuffer(batch.column(c)[i].as_py(), np.int64) for c in ("x", "y", "pn"))
                real = y != START
                x, y, n = x[real], y[real], n[real]
                none, ones = np.zeros_like(n), np.ones_like(n)
                (form,), values = summed([np.concatenate([x, y])], [np.concatenate([none, n]), np.concatenate([n, none]), np.concatenate([ones, none])])
                # An end mark is followed by FIN alone, which is not a pair of a part: it is no history.
                yield pa.RecordBatch.from_arrays([pa.array(form), *(pa.array(v) for v in values)], ["form", "n1", "n2", "t2"])

    made = store.select("x", "y", "pn").mapInArrow(sums, "form long, n1 long, n2 long, t2 long")
    return made.groupBy("form").agg(*(F.sum(c).alias(c) for c in ("n1", "n2", "t2")))


class Model:
    """A trigram model in parts. keep: writes a table and reads it again."""

    def __init__(self, store: DataFrame, keep):
        self.store = store
        self.forms = keep(forms_of(store), "packed_forms")

    def totals(self):
        """What WittenBell.totals gives."""
        mark = lambda key, c: F.max(F.when(F.col("form") == key, F.col(c)))
        t = self.forms.agg(F.count(F.when(F.col("n1") > 0, 1)).alias("v"), F.coalesce(F.sum("n1"), F.lit(0)).alias("n"), mark(END, "n1").alias("end_n"), mark(START, "n2").alias("start_n"), mark(START, "t2").alias("start_t"))
        return t.select(F.struct("v", "n", "end_n", "start_n", "start_t")).scalar()

    def answers(self, blocks: DataFrame, questions: DataFrame, ask: list[str], tell: list[str], name: str) -> DataFrame:
        """blocks with a list `name` of arrays: the rows of `tell` (the first of which are those of `ask`) that a block's questions
        (p, block, q) meet; ask: the store's columns that hold what is asked for."""
        wide = len(ask)

        def look(asked: pa.Table, known: pa.Table) -> pa.Table:
            if not known.num_rows or not asked.num_rows:
                return pa.table([pa.array([], pa.int64()), pa.array([], pa.binary())], ["block", "a"])
            have = [np.frombuffer(known.column(c)[0].as_py(), np.int64) for c in tell]
            index, out = Rows(have[:wide]), []
            for q in asked.column("q").to_pylist():
                hit = index.places(list(np.frombuffer(q, np.int64).reshape(wide, -1)))
                out.append(np.stack([h[hit] for h in have]).tobytes())
            return pa.table([asked.column("block").combine_chunks(), pa.array(out, pa.binary())], ["block", "a"])

        store = self.store.select("p", *tell)
        got = questions.groupBy("p").cogroup(store.groupBy("p")).applyInArrow(look, "block long, a binary")
        return blocks.join(got.groupBy("block").agg(F.collect_list("a").alias(name)), "block", "left")


class Rows:
    """Distinct rows of numbers, ascending, to be found again."""

    def __init__(self, cols: list[np.ndarray]):
        self.names = np.unique(np.concatenate(cols))
        self.steps, self.key = [], None
        for col in cols:
            code = np.searchsorted(self.names, col)
            if self.key is not None:
                # The rows so far are numbered, so two factors of at most the number of rows never overflow.
                heads = np.unique(self.key)
                self.steps.append(heads)
                code = np.searchsorted(heads, self.key) * len(self.names) + code
            self.key = code

    def places(self, cols: list[np.ndarray]) -> np.ndarray:
        """Where the rows of `cols` that are among these stand."""
        if not len(self.key):
            return np.zeros(0, np.int64)
        live, key = np.arange(len(cols[0])), None
        for k, col in enumerate(cols):
            live, code = _known(self.names, col[live], live)
            if k:
                rest, head = _known(self.steps[k - 1], key[live], live)
                code = head * len(self.names) + code[np.isin(live, rest, assume_unique=True)]
                live = rest
            key = np.zeros(len(cols[0]), np.int64)
            key[live] = code
        return _known(self.key, key[live], live)[1]


def _known(have: np.ndarray, want: np.ndarray, who: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(those of `who` whose value is among `have`, its place there)."""
    at = np.minimum(np.searchsorted(have, want), len(have) - 1)
    hit = have[at] == want
    return who[hit], at[hit]


QUESTION = "p int, block long, q binary"


def asked_parts(block: int, keys: list[np.ndarray], parts: int) -> pa.RecordBatch:
    """QUESTION rows of a block: what it asks of every part."""
    p = part_of(keys[0], keys[1], parts)
    by = np.argsort(p, kind="stable")
    cut = np.searchsorted(p[by], np.arange(parts + 1))
    own = np.flatnonzero(np.diff(cut))
    q = [np.stack([k[by[cut[i] : cut[i + 1]]] for k in keys]).tobytes() for i in own]
    return pa.RecordBatch.from_arrays([pa.array(own, pa.int32()), pa.array(np.full(len(own), block, np.int64)), pa.array(q, pa.binary())], ["p", "block", "q"])


def told(block: pa.RecordBatch, name: str, wide: int) -> list[np.ndarray]:
    """The columns of the answers that a block got."""
    got = block.column(name)[0].as_py() or []
    return list(np.concatenate([np.zeros((wide, 0), np.int64), *(np.frombuffer(a, np.int64).reshape(wide, -1) for a in got)], axis=1))
