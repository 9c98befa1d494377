"""Toxicity: a gapped-subsequence string kernel, Nystroem landmarks and a linear support vector machine.

Kernel: two tokens are alike in so far as they share subsequences of ORDER characters, each weighted by DECAY for every
character it spans in either token, normalised to 1 for equal tokens. A sign marks the start of a token. Inserted
characters, dots or spaces between letters cost a factor each instead of hiding a word. Tokens that tell labelled
documents apart, and clean tokens that an earlier round took for toxic, are the landmarks of a Nystroem map; a linear
SVM over that map judges tokens. What the kernel compares are the tokens of sentences, not whole sentences: a sentence is as bad as
its worst token, a document as its worst sentence, through a logistic curve fitted on training documents. All tokens of clean
documents' sentences are clean; in a toxic document the sentences' worst tokens speak for it (chosen anew in each round). The
margin that the SVM asks of a token grows with its evidence: a token of many toxic documents and no clean one is held farther
from the boundary than a witness of one document, and so are its spellings with one letter inserted or doubled.

An insult cut by spaces into pieces of two or more letters is not seen as one token, nor is one made of harmless words.

Scoring is exact and independent of the number of landmarks: SVM weight, map and landmarks add up to one weight for every
subsequence of ORDER characters, so a token's margin is a sum over its own subsequences divided by its norm.

Tokens are runs between white space, lower case, stripped of outer punctuation; runs of single characters form one token;
tokens over TOKEN characters are read in overlapping windows, so whole texts count. Bounds of training, and of training alone:
at most TRAIN_PER_CLASS labelled documents a class, by hash order, of at most TRAIN_CHARS characters; of their clean tokens
the SVM takes the TRAIN_TOKENS / 3 most frequent, TRAIN_TOKENS of the rest at even steps, and TRAIN_TOKENS hard ones a round.

Edge cases: null and empty texts score as a text without tokens; without labels of both classes every score is the share
of toxic labels (0 without labels); labels without document and null labels are ignored; repeated rows are each scored;
extra columns are ignored. Labels, lang, source and id are never inputs of a score.
"""

from __future__ import annotations

import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import slices, table

ORDER = 3
DECAY = 0.6
LANDMARKS = 160
TOKEN = 20
ROUNDS = 3
COST = 10.0
TOXIC_SHARE = 0.5
TRAIN_PER_CLASS = 2000
TRAIN_CHARS = 200_000
TRAIN_TOKENS = 6000
THRESHOLD = 0.7
MEMO_TOKENS = 100_000
#: Margins asked of tokens: of the surest, and of their altered spellings.
SURE, ALTERED = 2.5, 1.8
#: Weights of subsequences are a cube over the alphabet up to this many entries, a sorted list beyond.
CUBE = 1 << 22
START = "^"
_ENDS = re.compile(r"[.!?;\n\r]+(?=\s|$)")
_TRIM = re.compile(r"^\W+|\W+$")
_INNER = re.compile(r"[\W_]+")
_SINGLE = re.compile(r"(?<!\S)(?:\w[^\S\n]+){2,}\w(?!\w)")


def tokens(text: str) -> list[list[str]]:
    """Sentences of tokens."""
    return [words_of(part) for part in _ENDS.split(text)]


def words_of(text: str) -> list[str]:
    """Tokens of a text, each with its start sign; a long token gives overlapping windows."""
    joined = _SINGLE.sub(lambda m: "".join(m[0].split()), text.lower())
    out = []
    for w in joined.split():
        if not w.isalnum():
            w = _TRIM.sub("", w)
            if not w:
                continue
            bare = _INNER.sub("", w)
            if bare != w and len(bare) <= TOKEN:
                out.append(START + bare)  # letters with signs between them, as one word too
        if len(w) <= TOKEN:
            out.append(START + w)
        else:
            out.append(START + w[:TOKEN])
            out += [w[i : i + TOKEN] for i in range(TOKEN // 2, len(w) - TOKEN // 2, TOKEN // 2)]
    return out


def _codes(words: list[str], width: int) -> np.ndarray:
    """Characters as numbers, padded with 0 to the width."""
    out = np.zeros((len(words), width), np.uint32)
    for i, w in enumerate(words):
        out[i, : len(w)] = np.frombuffer(w.encode("utf-32-le", "surrogatepass"), np.uint32)
    return out


def kernel(a: list[str], b: list[str], order: int = ORDER, decay: float = DECAY) -> np.ndarray:
    """Unnormalised subsequence kernel of every token of a with every token of b, by the usual dynamic programme.

    The inner recurrence along b is one product with a triangular matrix of decays; the outer one runs along a.
    """
    if not a or not b:
        return np.zeros((len(a), len(b)), np.float32)
    la, lb = max(map(len, a)), max(map(len, b))
    lam = np.float32(decay)
    power = np.arange(lb)[None, :] - np.arange(lb)[:, None]
    tri = np.where(power >= 0, decay ** np.maximum(power, 0), 0).astype(np.float32)
    cb = _codes(b, lb)
    out = np.zeros((len(a), len(b)), np.float32)
    step = max(1, 400_000 // (len(b) * lb))
    for s in range(0, len(a), step):
        ca = _codes(a[s : s + step], la)
        n = len(ca)
        # inner[i]: weight of common subsequences of length i that end anywhere before the next character of b
        inner = [np.ones((n, len(b), lb), np.float32)] + [np.zeros((n, len(b), lb), np.float32) for _ in range(order - 1)]
        total = np.zeros((n, len(b)), np.float32)
        for x in range(int(la)):
            same = (ca[:, x, None, None] == cb[None]) & (ca[:, x, None, None] != 0)
            if not same.any():
                for i in range(1, order):
                    inner[i] *= lam
                continue
            total += lam * lam * (same * _before(inner[order - 1])).sum(axis=2)
            new = []
            for i in range(1, order):
                ended = lam * lam * (same * (_before(inner[i - 1]) if i > 1 else inner[0]))
                new.append(lam * inner[i] + ended @ tri)
            inner[1:] = new
        out[s : s + n] = total
    return out


def explicit_kernel(a: list[str], b: list[str], decay: float = DECAY) -> np.ndarray:
    """The same for order 3 from explicit subsequences: those of every token of b are a row each, those of a are looked up."""
    code = {x: i + 1 for i, x in enumerate(sorted({x for w in b for x in w}))}
    wide = len(code) + 1
    total: dict[int, dict[int, float]] = {}
    for m, w in enumerate(b):
        c = [code[x] for x in w]
        for i in range(len(c) - 2):
            for j in range(i + 1, len(c) - 1):
                for k in range(j + 1, len(c)):
                    row = total.setdefault((c[i] * wide + c[j]) * wide + c[k], {})
                    row[m] = row.get(m, 0.0) + decay ** (k - i + 1)
    out = np.zeros((len(a), len(b)), np.float32)
    if not total or not a:
        return out
    keys = np.array(sorted(total), np.int64)
    table = np.zeros((len(keys), len(b)), np.float32)
    for r, key in enumerate(keys.tolist()):
        for m, v in total[key].items():
            table[r, m] = v
    size = np.array([len(w) for w in a])
    for n in np.unique(size[size >= ORDER]).tolist():
        part = np.flatnonzero(size == n)
        raw = np.frombuffer("".join([a[i] for i in part.tolist()]).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(-1, n)
        seen, back = np.unique(raw, return_inverse=True)
        c = np.array([code.get(chr(x), 0) if x < 0x110000 else 0 for x in seen.tolist()], np.int64)[back].reshape(-1, n)
        for i in range(n - 2):
            for j in range(i + 1, n - 1):
                two = (c[:, i] * wide + c[:, j]) * wide
                for k in range(j + 1, n):
                    key = two + c[:, k]
                    at = np.minimum(np.searchsorted(keys, key), len(keys) - 1)
                    hit = np.flatnonzero(keys[at] == key)
                    if len(hit):
                        out[part[hit]] += np.float32(decay ** (k - i + 1)) * table[at[hit]]
    return out


def _before(x: np.ndarray) -> np.ndarray:
    """Values one character earlier along b."""
    out = np.zeros_like(x)
    out[..., 1:] = x[..., :-1]
    return out


def self_kernel(words: list[str]) -> np.ndarray:
    """Kernel of each token with itself."""
    out = np.zeros(len(words), np.float32)
    for i in range(0, len(words), 512):
        part = words[i : i + 512]
        w = max(map(len, part))
        c = _codes(part, w)
        out[i : i + len(part)] = _paired(c, c)
    return out


def _paired(ca: np.ndarray, cb: np.ndarray, order: int = ORDER, decay: float = DECAY) -> np.ndarray:
    """Kernel of row i of ca with row i of cb."""
    lb = cb.shape[1]
    lam = np.float32(decay)
    power = np.arange(lb)[None, :] - np.arange(lb)[:, None]
    tri = np.where(power >= 0, decay ** np.maximum(power, 0), 0).astype(np.float32)
    inner = [np.ones((len(ca), lb), np.float32)] + [np.zeros((len(ca), lb), np.float32) for _ in range(order - 1)]
    total = np.zeros(len(ca), np.float32)
    for x in range(ca.shape[1]):
        same = (ca[:, x, None] == cb) & (ca[:, x, None] != 0)
        total += lam * lam * (same * _before(inner[order - 1])).sum(axis=1)
        inner[1:] = [lam * inner[i] + (lam * lam * (same * (_before(inner[i - 1]) if i > 1 else inner[0]))) @ tri for i in range(1, order)]
    return total


@dataclass
class Model:
    """Weight of every subsequence (over the landmarks' characters), bias, and the logistic curve; or a constant.

    keys: the subsequences that have a weight, ascending, where the alphabet is too large for a cube; else None.
    """

    alphabet: str
    weight: np.ndarray
    bias: float
    slope: float
    shift: float
    landmarks: list[str]
    constant: float | None = None
    keys: np.ndarray | None = None

    def _weight_of(self, key: np.ndarray) -> np.ndarray:
        if self.keys is None:
            return self.weight[key]
        at = np.minimum(np.searchsorted(self.keys, key), len(self.keys) - 1)
        return np.where(self.keys[at] == key, self.weight[at], np.float32(0))

    def margins(self, words: list[str]) -> np.ndarray:
        """SVM margin of tokens; words of one length are worked on together."""
        out = np.empty(len(words))
        size = np.array([len(w) for w in words], np.int64)
        order = np.argsort(size, kind="stable")
        codes = {ord(c): i + 1 for i, c in enumerate(self.alphabet)}
        wide = len(self.alphabet) + 1
        at = 0
        while at < len(words):
            n = int(size[order[at]])
            stop = min(int(np.searchsorted(size[order], n, side="right")), at + 8192)
            part = order[at:stop]
            raw = np.frombuffer("".join([words[i] for i in part.tolist()]).encode("utf-32-le", "surrogatepass"), np.uint32).reshape(-1, n)
            seen, back = np.unique(raw, return_inverse=True)
            c = np.array([codes.get(x, 0) for x in seen.tolist()], np.int64)[back].reshape(-1, n)
            total = np.zeros(len(part), np.float32)
            for i in range(n - 2):
                for j in range(i + 1, n - 1):
                    two = (c[:, i] * wide + c[:, j]) * wide
                    for k in range(j + 1, n):
                        total += np.float32(DECAY ** (k - i + 1)) * self._weight_of(two + c[:, k])
            norm = np.sqrt(np.maximum(_paired(raw, raw), 1e-12)) if n >= ORDER else np.ones(len(part))
            out[part] = total / norm + self.bias
            at = stop
        return out

    def score(self, margin: np.ndarray) -> np.ndarray:
        z = np.clip(self.slope * np.clip(margin, -3, 3) + self.shift, -40, 40)
        return 1 / (1 + np.exp(-z))


class Scorer:
    """A model with a bounded memo of token margins."""

    def __init__(self, model: Model):
        self.m, self.memo = model, {}

    def learn(self, words: set[str]) -> None:
        fresh = [w for w in words if w not in self.memo]
        if len(fresh) + len(self.memo) > MEMO_TOKENS:
            self.memo = {}
            fresh = list(words)
        self.memo.update(zip(fresh, self.m.margins(fresh).tolist(), strict=True))

    def documents(self, texts: list[str]) -> np.ndarray:
        """The worst sentence's margin of every text: the largest of its tokens'."""
        cut = [words_of(_ENDS.sub(" \n ", t)) for t in texts]
        self.learn({w for c in cut for w in c if len(w) > ORDER})
        get, low = self.memo.__getitem__, self.m.bias - 10.0
        return np.array([max((get(w) for w in c if len(w) > ORDER), default=low) for c in cut])


def _spread(ranked: list[str], have: list[str], most: int, alike: float = 0.85) -> list[str]:
    """Adds ranked tokens that are not too close to one taken before."""
    out = list(have)
    norm = np.sqrt(self_kernel(out)) if out else np.zeros(0)
    for w in ranked:
        if len(out) >= most:
            break
        own = float(np.sqrt(self_kernel([w])[0]))
        if own == 0 or (out and (kernel([w], out)[0] / np.maximum(own * norm, 1e-9)).max() > alike):
            continue
        out.append(w)
        norm = np.append(norm, own)
    return out


def _weights(landmarks: list[str], beta: np.ndarray, cube: int = CUBE) -> tuple[str, np.ndarray, np.ndarray | None]:
    """(alphabet, weights, keys): the sum of the landmarks' subsequence vectors, each divided by its norm and times beta."""
    alphabet = "".join(sorted({c for w in landmarks for c in w}))
    wide = len(alphabet) + 1
    code = {c: i + 1 for i, c in enumerate(alphabet)}
    norm = np.sqrt(np.maximum(self_kernel(landmarks), 1e-12))
    total: dict[int, float] = {}
    for w, b, n in zip(landmarks, beta.tolist(), norm.tolist(), strict=True):
        c = [code[x] for x in w]
        for i in range(len(c) - 2):
            for j in range(i + 1, len(c) - 1):
                for k in range(j + 1, len(c)):
                    key = (c[i] * wide + c[j]) * wide + c[k]
                    total[key] = total.get(key, 0.0) + b / n * DECAY ** (k - i + 1)
    keys = np.array(sorted(total), np.int64)
    value = np.array([total[k] for k in keys.tolist()], np.float32)
    if wide**ORDER > cube and len(keys):
        return alphabet, value, keys
    out = np.zeros(wide**ORDER, np.float32)
    out[keys] = value
    return alphabet, out, None


def altered(word: str) -> list[str]:
    """Spellings of a token with one letter doubled or one inserted, about its middle; the start sign stays."""
    if len(word) < ORDER + 2:
        return []
    mid = len(word) // 2 + 1
    return [word[:mid] + word[mid - 1 :], word[:mid] + "x" + word[mid:], word[: mid - 1] + "-" + word[mid - 1 :], word[: mid + 1] + word[mid:]]


def asked(word: str, bad: dict[str, int], good: dict[str, int]) -> float:
    """The margin that a toxic token is to have: 1 for a witness of one document, SURE for one of many and of no clean one."""
    odds = np.log2((bad.get(word, 0) + 1) / (2 * good.get(word, 0) + 1))
    return float(np.clip(odds / 2, 1.0, SURE))


def fit(texts: list[str], toxic: list[int], landmarks: int = LANDMARKS) -> Model:
    """Trains on whole documents with labels; see module text."""
    y = np.array(toxic, np.int64)
    flat = Model("", np.zeros(1, np.float32), 0.0, 1.0, 0.0, [], float(y.mean()) if len(y) else 0.0)
    if not len(y) or y.min() == y.max():
        return flat
    bags = [{w for s in tokens(t) for w in s if len(w) > ORDER} for t in texts]
    bad: dict[str, int] = {}
    good: dict[str, int] = {}
    for bag, v in zip(bags, y.tolist(), strict=True):
        n = bad if v else good
        for w in bag:
            n[w] = n.get(w, 0) + 1
    # Tokens that clean documents hold are clean; the others of toxic documents are open.
    ranked = sorted((w for w in bad if w not in good), key=lambda w: (-bad[w], w))
    if not ranked or not good:
        return flat
    share = int(y.sum()) / len(y)
    telling = [w for w in ranked if bad[w] >= max(2, 0.002 * y.sum())] or ranked[:50]
    usual = sorted(good, key=lambda w: (-good[w], w))
    marks = _spread(telling, [], landmarks * 5 // 8)
    marks = _spread(usual, marks, len(marks) + landmarks // 8)
    clean = usual[: TRAIN_TOKENS // 3] + usual[TRAIN_TOKENS // 3 :: max(1, len(usual) // TRAIN_TOKENS)][:TRAIN_TOKENS]
    speaks = set(telling)
    model = flat
    toxic_bags = [sorted(w for w in b if w not in good) for b, v in zip(bags, y.tolist(), strict=True) if v]
    everything = sorted(set().union(*bags))
    for turn in range(ROUNDS):
        toxic_words = sorted(speaks)
        sure = [w for w in toxic_words if asked(w, bad, good) >= SURE]
        variants = sorted({v for w in sure for v in altered(w) if v not in good and v not in speaks})
        words = toxic_words + variants + clean
        t = np.concatenate([[asked(w, bad, good) for w in toxic_words], np.full(len(variants), ALTERED), -np.ones(len(clean))])
        norm = np.sqrt(np.maximum(self_kernel(marks), 1e-12))
        own = np.sqrt(np.maximum(self_kernel(words), 1e-12))
        k = explicit_kernel(words, marks).astype(np.float64) / (own[:, None] * norm[None, :])
        km = kernel(marks, marks).astype(np.float64) / (norm[:, None] * norm[None, :])
        value, vector = np.linalg.eigh((km + km.T) / 2)
        keep = value > 1e-4
        root = vector[:, keep] * value[keep] ** -0.5
        weigh = np.array([bad.get(w, 1) for w in toxic_words] + [2] * len(variants), np.float64) ** 0.5
        cost = np.concatenate([weigh / weigh.sum() * len(clean) * TOXIC_SHARE, np.ones(len(clean))]) * COST
        w, bias = _svm(k @ root, t, cost)
        alphabet, weight, keys = _weights(marks, root @ w)
        model = Model(alphabet, weight, bias, 1.0, 0.0, marks, keys=keys)
        margin = dict(zip(everything, model.margins(everything).tolist(), strict=True))
        if turn + 1 < ROUNDS:
            # Witnesses: each toxic document's worst open tokens. Clean tokens taken for toxic become examples and landmarks.
            speaks = set()
            for b in toxic_bags:
                top = sorted(b, key=lambda w: -margin[w])[:3]
                speaks |= {w for i, w in enumerate(top) if i == 0 or margin[w] > 0}
            hard = sorted((w for w in good if margin[w] > -0.7), key=lambda w: (-margin[w] * good[w] ** 0.1, w))[:TRAIN_TOKENS]
            clean = list(dict.fromkeys(hard + clean))
            marks = _spread(hard, marks, min(landmarks, len(marks) + landmarks // 8))
    worst = np.array([max((margin[w] for w in b), default=model.bias - 10.0) for b in bags])
    model.slope, model.shift = _logistic(worst, y)
    return model


def _svm(x: np.ndarray, y: np.ndarray, cost: np.ndarray, rounds: int = 60) -> tuple[np.ndarray, float]:
    """L2-regularised squared-hinge SVM by Newton steps on the active rows; the bias is unpenalised in effect.

    y: the class by its sign, the margin asked for by its size.
    """
    z = np.column_stack([x, np.ones(len(x))])
    w = np.zeros(z.shape[1])
    reg = np.eye(len(w))
    reg[-1, -1] = 1e-3
    for _ in range(rounds):
        active = np.sign(y) * (z @ w) < np.abs(y)
        za, ca = z[active], cost[active]
        new = np.linalg.solve(reg + (za * ca[:, None]).T @ za, (za * ca[:, None]).T @ y[active])
        if np.allclose(new, w, atol=1e-8):
            break
        w = new
    return w[:-1], float(w[-1])


def _logistic(margin: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and shift of P(toxic | margin), smoothed targets, by Newton steps."""
    pos, neg = max(1, int(y.sum())), max(1, int((1 - y).sum()))
    t = np.where(y == 1, (pos + 1) / (pos + 2), 1 / (neg + 2))
    z = np.column_stack([np.clip(margin, -3, 3), np.ones(len(margin))])
    w = np.array([1.0, 0.0])
    for _ in range(100):
        p = 1 / (1 + np.exp(-np.clip(z @ w, -30, 30)))
        g = z.T @ (p - t) + 1e-3 * w
        h = (z * np.maximum(p * (1 - p), 1e-6)[:, None]).T @ z + 1e-3 * np.eye(2)
        step = np.linalg.solve(h, g)
        w = w - np.clip(step, -5, 5)
        if np.abs(step).max() < 1e-6:
            break
    return float(max(w[0], 1e-3)), float(w[1])


def held_out(doc_id: Column) -> Column:
    """Rows that no label is learned from: crc32 of the id as text leaves 1 modulo 3."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % 3 == 1, F.lit(False))


def train(docs: DataFrame, labels: DataFrame, per_class: int = TRAIN_PER_CLASS, chars: int = TRAIN_CHARS) -> Model:
    """A model from at most per_class labelled documents a class, of at most `chars` characters, in hash order."""
    known = labels.select("doc_id", F.col("toxic").cast("int").alias("toxic")).filter("toxic is not null and doc_id is not null").filter(~held_out(F.col("doc_id"))).groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    usable = docs.select("doc_id", "text").filter(F.col("text").isNotNull() & (F.char_length("text") <= chars))
    ids = usable.select("doc_id", F.char_length("text").alias("n")).join(known, "doc_id").select("doc_id", "toxic").distinct()
    order = F.xxhash64(F.col("doc_id"))
    parts = [ids.filter(F.col("toxic") == v).orderBy(order, "doc_id").limit(per_class) for v in (0, 1)]
    chosen = {r["doc_id"]: r["toxic"] for p in parts for r in p.collect()}  # at most 2 * per_class ids
    if not chosen:
        return fit([], [])
    picked = usable.filter(F.col("doc_id").isin(list(chosen))).orderBy("doc_id", "text").collect()
    return fit([r["text"] for r in picked], [int(chosen[r["doc_id"]] > 0) for r in picked])


def _judge(model: Model):
    """texts -> scores, with one memo for as long as the function lives."""
    scorer = Scorer(model)

    def judge(texts) -> np.ndarray:
        if model.constant is not None:
            return np.full(len(texts), model.constant)
        return np.round(model.score(scorer.documents([t or "" for t in texts])), 6)

    return judge


_JUDGES: dict[int, object] = {}


def _judge_of(model: Model):
    """One judge per worker and model; only the latest is kept."""
    key = hash((model.weight.tobytes(), b"" if model.keys is None else model.keys.tobytes(), model.bias, model.slope, model.shift, model.constant))
    if key not in _JUDGES:
        _JUDGES.clear()
        _JUDGES[key] = _judge(model)
    return _JUDGES[key]


def scores(docs: DataFrame, model: Model, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, score, predicted for every row; the model (bounded by its alphabet) is broadcast."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        judge = _judge_of(shared.value)
        for b in slices(batches, "text"):
            got = judge(b.column("text").to_pylist())
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.array(got, pa.float64()), pa.array((got >= THRESHOLD).astype(np.int32))], ["id", "score", "predicted"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, score double, predicted int").withColumnRenamed("id", id_col)


def keep_clean(docs: DataFrame, model: Model, text_col: str = "text") -> DataFrame:
    """The rows of docs, all columns, that the model does not call toxic; one pass without a shuffle."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches):
        judge = _judge_of(shared.value)
        for b in slices(batches, text_col):
            yield b.filter(pa.array(judge(b.column(text_col).to_pylist()) < THRESHOLD))

    return docs.mapInArrow(run, docs.schema)


def op1_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    got = scores(docs, train(docs, table(spark, sf_dir, "labels")))
    return got.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", "predicted")
