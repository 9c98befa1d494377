"""Token counts: greedy longest-match word pieces in linear time, counted without building them.

The vocabulary becomes a character trie with a failure link and a popped-token count at every node. Reading a word's
characters, a missing edge pops the tokens that the node's longest-match prefix is known to give and continues at the
failure node, so each character costs amortised constant time and no piece is ever materialised.

A word starts with the mark U+2581: pieces that carry the mark are word-initial, the others continue a word. Words
are the runs between Unicode white space. A character that no piece starts with counts as its UTF-8 bytes (byte
fallback). Edge cases: null or empty text has 0 words and 0 tokens; repeated rows are each counted; other columns are
ignored; a word of any length is read whole.
"""

from __future__ import annotations

from collections.abc import Iterable

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import slices, table

MARK = "▁"
#: Default vocabulary file; a parameter of every entry point.
PIECE_MODEL = "/opt/tokenizers/piece_bpe_32k.model"
#: Distinct words a worker remembers before it starts afresh; it bounds memory and changes no count.
MEMO_WORDS = 200_000


def model_pieces(path: str = PIECE_MODEL) -> list[str]:
    """The ordinary pieces of a SentencePiece model file."""
    import sentencepiece

    sp = sentencepiece.SentencePieceProcessor(model_file=path)
    return [sp.id_to_piece(i) for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i) or sp.is_byte(i))]


class LongestMatch:
    """Trie with failure links and popped counts. edges: (node, char) -> node."""

    def __init__(self, pieces: Iterable[str]):
        self.edges: dict[tuple[int, str], int] = {}
        parent, char, ends = [-1], [""], [0]

        def add(piece: str, cost: int) -> None:
            node = 0
            for c in piece:
                nxt = self.edges.get((node, c))
                if nxt is None:
                    nxt = self.edges[node, c] = len(parent)
                    parent.append(node)
                    char.append(c)
                    ends.append(0)
                node = nxt
            ends[node] = ends[node] or cost

        pieces = [p for p in pieces if p]
        for p in pieces:
            add(p, 1)
        #: A character inside pieces that is no piece itself falls back to its bytes, so a match never gets stuck.
        for c in {c for p in pieces for c in p}:
            add(c, len(c.encode()))
        n = len(parent)
        self.fail, self.popped = [-1] * n, [0] * n
        depth = [0] * n
        for v in range(1, n):
            depth[v] = depth[parent[v]] + 1
        for v in sorted(range(1, n), key=depth.__getitem__):
            if ends[v]:
                self.fail[v], self.popped[v] = 0, ends[v]
                continue
            z, pops = self.fail[parent[v]], self.popped[parent[v]]
            while z >= 0 and (z, char[v]) not in self.edges:
                pops += self.popped[z]
                z = self.fail[z]
            self.fail[v], self.popped[v] = (self.edges[z, char[v]], pops) if z >= 0 else (-1, pops)

    def count(self, word: str) -> int:
        """Tokens of one word, the mark included."""
        node = total = 0
        edges, fail, popped = self.edges, self.fail, self.popped
        for c in word:
            nxt = edges.get((node, c))
            while nxt is None and node > 0:
                total += popped[node]
                node = fail[node]
                nxt = edges.get((node, c))
            if nxt is None:
                total += len(c.encode())
                node = 0
            else:
                node = nxt
        while node > 0:
            total += popped[node]
            node = fail[node]
        return total


class _Memo(dict):
    def __init__(self, auto: LongestMatch):
        super().__init__()
        self.auto = auto

    def __missing__(self, word: str) -> int:
        if len(self) >= MEMO_WORDS:
            self.clear()
        got = self.auto.count(MARK + word)
        if len(word) <= 64:
            self[word] = got
        return got


_BUILT: dict[tuple, _Memo] = {}


def _built(pieces: list[str]) -> _Memo:
    """The automaton of this vocabulary, built once per worker; only the latest is kept."""
    key = (len(pieces), hash(tuple(pieces)))
    if key not in _BUILT:
        _BUILT.clear()
        _BUILT[key] = _Memo(LongestMatch(pieces))
    return _BUILT[key]


def token_counts(docs: DataFrame, pieces: Iterable[str], id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """id, n_words, n_tokens for every row; the vocabulary (bounded by its file) is broadcast once."""
    shared = docs.sparkSession.sparkContext.broadcast(list(pieces))

    def run(batches):
        memo = _built(shared.value)
        for b in slices(batches, "text"):
            words, tokens = [], []
            for t in b.column("text").to_pylist():
                parts = t.split() if t else ()
                words.append(len(parts))
                tokens.append(sum(map(memo.__getitem__, parts)))
            yield pa.RecordBatch.from_arrays([b.column("id"), pa.array(words, pa.int64()), pa.array(tokens, pa.int64())], ["id", "n_words", "n_tokens"])

    rows = docs.select(F.col(id_col).cast("long").alias("id"), F.col(text_col).alias("text"))
    return rows.mapInArrow(run, "id long, n_words long, n_tokens long").withColumnRenamed("id", id_col)


def op3_token_counts(spark: SparkSession, sf_dir: str, model: str = PIECE_MODEL) -> DataFrame:
    return token_counts(table(spark, sf_dir, "documents"), model_pieces(model))
