"""Best paths through many lattices at once, as array operations over a batch of units.

A batch is cut into slices of bounded size. Nodes are edges of lattices; arcs join an edge to those that start where it ends.
Arcs are relaxed position by position for all units of a slice together. Ties go to the path whose list of syllables sorts
first: two paths over the same characters differ first where one has a cut and the other has none, and the one with the cut
sorts first, so a path's cuts as bits (the first position highest) order it, and ties need no strings.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa

from ..functions import latin as la

#: Lattice edges worked on together; bounds the memory of a worker, not what is decoded.
SLICE_EDGES = 60_000
BITS = 62


def spans(starts: np.ndarray, counts: np.ndarray) -> np.ndarray:
    """start, start+1, .. for every start, as many as its count."""
    begin = np.cumsum(counts) - counts
    return np.arange(int(counts.sum())) - np.repeat(begin - starts, counts)


def distinct(x: np.ndarray) -> np.ndarray:
    """The distinct numbers, ascending; by a sort, which is faster here than the table of numpy's own."""
    x = np.sort(x)
    return x[np.concatenate([[True], x[1:] != x[:-1]])] if len(x) else x


@dataclass
class Lattice:
    """Nodes (edges, and a start and an end mark for every unit) and arcs between them."""

    n_units: int
    unit: np.ndarray
    b: np.ndarray
    e: np.ndarray
    code: np.ndarray
    odd: np.ndarray
    src: np.ndarray
    dst: np.ndarray


def lattice_of(lengths: np.ndarray, per_unit: np.ndarray, b: np.ndarray, e: np.ndarray, code: np.ndarray, odd: np.ndarray, start: int, end: int) -> Lattice:
    """Adds marks to the edges and joins them. Nodes 0..n-1 are start marks, n..2n-1 end marks, then the edges in order."""
    n = len(lengths)
    unit = np.concatenate([np.arange(n), np.arange(n), np.repeat(np.arange(n), per_unit)])
    b = np.concatenate([np.full(n, -1), lengths, b]).astype(np.int64)
    e = np.concatenate([np.zeros(n, np.int64), lengths + 1, e]).astype(np.int64)
    code = np.concatenate([np.full(n, start), np.full(n, end), code]).astype(np.int64)
    odd = np.concatenate([np.zeros(2 * n, bool), odd])
    wide = int(lengths.max()) + 3
    ends = unit * wide + e
    by = np.argsort(ends, kind="stable")
    begins = np.where(b >= 0, unit * wide + b, -1)
    low, high = np.searchsorted(ends[by], begins, "left"), np.searchsorted(ends[by], begins, "right")
    count = np.where(b >= 0, high - low, 0)
    return Lattice(n, unit, b, e, code, odd, by[spans(low, count)], np.repeat(np.arange(len(unit)), count))


def masks(lat: Lattice, words: int) -> np.ndarray:
    """Every node's own cut (where it ends), as bits; marks have none."""
    out = np.zeros((len(lat.unit), words), np.int64)
    real = np.arange(2 * lat.n_units, len(lat.unit))
    at = lat.e[real]
    out[real, at // BITS] = np.int64(1) << (BITS - 1 - at % BITS)
    return out


def relax(n_states: int, init: np.ndarray, level: np.ndarray, src: np.ndarray, dst: np.ndarray, cost: np.ndarray, own: np.ndarray, best: int, sorted_in: bool = False):
    """(cost, previous state and its rank) of the `best` cheapest paths to every state, by increasing level.

    own: the cut bits that a state adds. All arcs into a state have its level, and come from states of lower levels or init.
    sorted_in: arcs ascend by level, and those into one state stand together.
    """
    words = own.shape[1]
    far = np.iinfo(np.int64).max // 4
    total = np.full((n_states, best), far, np.int64)
    bits = np.zeros((n_states, best, words), np.int64)
    back = np.full((n_states, best), -1, np.int64)
    rank = np.zeros((n_states, best), np.int64)
    total[init, 0] = 0
    if not sorted_in:
        order = np.lexsort((dst, level))
        level, src, dst, cost = level[order], src[order], dst[order], cost[order]
    cuts = np.flatnonzero(np.concatenate([[True], level[1:] != level[:-1], [True]])) if len(level) else np.zeros(1, np.int64)
    for lo, hi in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
        s, d, c = src[lo:hi], dst[lo:hi], cost[lo:hi]
        if best == 1:
            cand = total[s, 0] + c
            first = np.flatnonzero(np.concatenate([[True], d[1:] != d[:-1]]))
            low = np.minimum.reduceat(cand, first)
            size = np.diff(np.append(first, len(d)))
            take = np.flatnonzero(cand == np.repeat(low, size))
            if len(take) > len(first):
                keys = [-bits[s[take], 0, w] for w in range(words - 1, -1, -1)]
                take = take[np.lexsort((*keys, d[take]))]
                take = take[np.concatenate([[True], d[take][1:] != d[take][:-1]])]
            place = np.zeros(len(take), np.int64)
            row, r = take, place
        else:
            cand = (total[s] + c[:, None]).ravel()
            row, r = np.divmod(np.arange(len(cand)), best)
            live = cand < far
            row, r, cand = row[live], r[live], cand[live]
            keys = [-bits[s[row], r, w] for w in range(words - 1, -1, -1)]
            by = np.lexsort((*keys, cand, d[row]))
            row, r = row[by], r[by]
            first = np.flatnonzero(np.concatenate([[True], d[row][1:] != d[row][:-1]])) if len(row) else np.zeros(0, np.int64)
            place = np.arange(len(row)) - np.repeat(first, np.diff(np.append(first, len(row))))
            keep = place < best
            row, r, place = row[keep], r[keep], place[keep]
        to, frm = d[row], s[row]
        total[to, place] = total[frm, r] + c[row]
        bits[to, place] = bits[frm, r] | own[to][:]
        back[to, place], rank[to, place] = frm, r
    return total, back, rank


def trace(finals: np.ndarray, ranks: np.ndarray, back: np.ndarray, rank: np.ndarray, node_of: np.ndarray, real: np.ndarray):
    """(which final, place from the end, node) of every real node on the paths that end in the finals."""
    who, place, node = [], [], []
    at, r, mine, step = finals.copy(), ranks.copy(), np.arange(len(finals)), 0
    while len(at):
        is_node = real[at]
        who.append(mine[is_node])
        place.append(np.full(int(is_node.sum()), step))
        node.append(node_of[at[is_node]])
        nxt, nr = back[at, r], rank[at, r]
        go = nxt >= 0
        at, r, mine, step = nxt[go], nr[go], mine[go], step + 1
    return np.concatenate(who), np.concatenate(place), np.concatenate(node)


class Prices:
    """Witten-Bell costs of arcs from the statistics that came with the rows of a batch."""

    def __init__(self, totals: dict):
        self.v, self.n = totals["v"], totals["n"]
        self.start, self.end = (totals["start_n"], totals["start_t"]), totals["end_n"]
        self.p0 = 1.0 / (self.v + 1)

    def first(self, n1: np.ndarray) -> np.ndarray:
        return (n1 + float(self.v) * self.p0) / float(self.n + self.v) if self.n else np.full(len(n1), self.p0)

    @staticmethod
    def mixed(seen: np.ndarray, hist_n: np.ndarray, hist_t: np.ndarray, lower: np.ndarray) -> np.ndarray:
        """The observed share and the level below; a history never seen (0) passes the level below on."""
        total = (hist_n + hist_t).astype(np.float64)
        return np.where(hist_n > 0, (seen + hist_t * lower) / np.where(total > 0, total, 1.0), lower)

    @staticmethod
    def micro(p: np.ndarray) -> np.ndarray:
        return np.floor(-np.log(p) * 1_000_000 + 0.5).astype(np.int64)


def numbers(col, field: str) -> np.ndarray:
    """A struct field of a list column as int64; null is 0."""
    import pyarrow.compute as pc

    return pc.fill_null(col.field(field), 0).to_numpy(zero_copy_only=False).astype(np.int64)


class Coder:
    """Strings of a batch as numbers."""

    def __init__(self, *arrays):
        whole = pa.concat_arrays([a.cast(pa.string()) for a in arrays] + [pa.array([la.START, la.END])]).dictionary_encode()
        self.names = whole.dictionary
        codes = whole.indices.to_numpy(zero_copy_only=False).astype(np.int64)
        cut = np.cumsum([0] + [len(a) for a in arrays])
        self.parts = [codes[a:b] for a, b in zip(cut[:-1], cut[1:], strict=True)]
        self.start, self.end = int(codes[-2]), int(codes[-1])


def flat_list(col):
    """(values, offsets from 0) of a list column, null lists being empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    off = np.concatenate([[0], np.cumsum(np.where(np.array(col.is_valid()), np.array(col.value_lengths().fill_null(0)), 0))]).astype(np.int64)
    return col.flatten(), off


def slices(batch: pa.RecordBatch, most: int = SLICE_EDGES):
    """Row ranges of a batch with about `most` edges each."""
    _, off = flat_list(batch.column("edges"))
    at = 0
    while at < batch.num_rows:
        stop = max(at + 1, int(np.searchsorted(off, off[at] + most, "right")) - 1)
        yield batch.slice(at, stop - at)
        at = stop


def _read(batch: pa.RecordBatch, *more):
    edges, off = flat_list(batch.column("edges"))
    coder = Coder(edges.field("form"), *more)
    lengths = np.array(batch.column("n"), np.int64)
    lat = lattice_of(lengths, np.diff(off), numbers(edges, "b"), numbers(edges, "e"), coder.parts[0], np.array(edges.field("odd")), coder.start, coder.end)
    return edges, coder, lat


def pair_requests(batches):
    """(unit, x, y): neighbouring seen syllables of every unit, marks included; others have no bigram to ask for."""
    for batch in batches:
        for part in slices(batch):
            edges, coder, lat = _read(part)
            n = lat.n_units
            as_word = np.concatenate([np.zeros(n, bool), np.ones(n, bool), numbers(edges, "n1") > 0])
            as_hist = np.concatenate([np.ones(n, bool), np.zeros(n, bool), numbers(edges, "n2") > 0])
            ask = as_hist[lat.src] & as_word[lat.dst]
            rows = np.unique(np.stack([lat.unit[lat.dst[ask]], lat.code[lat.src[ask]], lat.code[lat.dst[ask]]], axis=1), axis=0)
            yield pa.RecordBatch.from_arrays([part.column("unit").take(pa.array(rows[:, 0])), coder.names.take(pa.array(rows[:, 1])), coder.names.take(pa.array(rows[:, 2]))], ["unit", "x", "y"])


def triple_requests(batches):
    """(unit, h1, h2, w): neighbouring seen pairs of every unit; a trigram whose pairs were never seen was not either."""
    for batch in batches:
        for part in slices(batch):
            pairs, poff = flat_list(part.column("pairs"))
            edges, coder, lat = _read(part, pairs.field("x"), pairs.field("y"))
            n, wide = lat.n_units, len(coder.names)
            owner = np.repeat(np.arange(n), np.diff(poff))
            seen = np.unique((owner * wide + coder.parts[1]) * wide + coder.parts[2])
            known = np.isin((lat.unit[lat.src] * wide + lat.code[lat.src]) * wide + lat.code[lat.dst], seen)
            src, dst = lat.src[known], lat.dst[known]
            by = np.argsort(dst, kind="stable")
            low, high = np.searchsorted(dst[by], src, "left"), np.searchsorted(dst[by], src, "right")
            left, right = by[spans(low, high - low)], np.repeat(np.arange(len(src)), high - low)
            rows = np.stack([lat.unit[dst[right]], lat.code[src[left]], lat.code[src[right]], lat.code[dst[right]]], axis=1)
            opening = np.flatnonzero(src < n)
            first = np.stack([lat.unit[dst[opening]], np.full(len(opening), coder.start), lat.code[src[opening]], lat.code[dst[opening]]], axis=1)
            rows = np.unique(np.concatenate([rows, first]), axis=0)
            yield pa.RecordBatch.from_arrays([part.column("unit").take(pa.array(rows[:, 0])), *(coder.names.take(pa.array(rows[:, k])) for k in (1, 2, 3))], ["unit", "h1", "h2", "w"])


RESULT = "unit string, place int, cost long, syls array<string>"


def decoder(order: int, best: int):
    """A function over batches (unit, n, edges, pairs, triples, totals) -> RESULT."""

    def run(batches):
        for batch in batches:
            for part in slices(batch):
                yield _decode(part, order, best)

    return run


def found(keys: np.ndarray, have: np.ndarray, values: list[np.ndarray]) -> list[np.ndarray]:
    """The values of every key, 0 where it is not among `have`, which ascends."""
    if not len(have):
        return [np.zeros(len(keys), np.int64) for _ in values]
    at = np.minimum(np.searchsorted(have, keys), len(have) - 1)
    hit = have[at] == keys
    return [np.where(hit, v[at], 0) for v in values]


def _decode(part: pa.RecordBatch, order: int, best: int) -> pa.RecordBatch:
    pairs, _ = flat_list(part.column("pairs"))
    more = [pairs.field("x"), pairs.field("y")]
    if order == 3:
        triples, _ = flat_list(part.column("triples"))
        more += [triples.field(c) for c in ("h1", "h2", "w")]
    edges, coder, lat = _read(part, *more)
    wide = len(coder.names)
    key2, first = np.unique(coder.parts[1] * wide + coder.parts[2], return_index=True)
    two, three = (key2, [numbers(pairs, c)[first] for c in ("n", "n3", "t3")]), None
    if order == 3:
        key3, first = np.unique((coder.parts[3] * wide + coder.parts[4]) * wide + coder.parts[5], return_index=True)
        three = key3, numbers(triples, "n")[first]
    price = Prices(part.column("totals")[0].as_py())
    return best_paths(lat, part.column("unit"), coder.names, (coder.start, wide), price, tuple(numbers(edges, c) for c in ("n1", "n2", "t2")), two, three, order, best)


def best_paths(lat: Lattice, units, names: pa.Array, codes: tuple, price: Prices, forms: tuple, pairs: tuple, triples: tuple | None, order: int, best: int) -> pa.RecordBatch:
    """RESULT of lattices. codes: of the start mark, and how many there are; forms: n1, n2, t2 of every edge; pairs and triples:
    ascending numbers (h * codes + w) and what the model has of them."""
    start, wide = codes
    n = lat.n_units
    ones = lambda x: np.full(n, x or 0, np.int64)
    n1 = np.concatenate([ones(0), ones(price.end), forms[0]])
    h_n = np.concatenate([ones(price.start[0]), ones(0), forms[1]])
    h_t = np.concatenate([ones(price.start[1]), ones(0), forms[2]])
    p1 = price.first(n1)
    key2 = lat.code[lat.src] * wide + lat.code[lat.dst]
    seen2, n3, t3 = found(key2, *pairs)
    p2 = price.mixed(seen2, h_n[lat.src], h_t[lat.src], p1[lat.dst])
    words = int(lat.e.max()) // BITS + 1
    own = masks(lat, words)
    fine = np.where(lat.odd[lat.dst], la.UNKNOWN_COST, 0)
    if order == 2:
        total, back, rank = relax(len(lat.unit), np.arange(n), lat.b[lat.dst], lat.src, lat.dst, price.micro(p2) + fine, own, best)
        finals, node_of, real = np.arange(n, 2 * n), np.arange(len(lat.unit)), np.arange(len(lat.unit)) >= 2 * n
    else:
        # What follows a pair that is no history costs the same whatever the pair's first syllable was, so such arcs share one state
        # for the node they lead to; only pairs that are histories have states of their own. An end mark's shared state gathers its unit.
        order3 = np.lexsort((n3 > 0, lat.dst, lat.b[lat.dst]))
        src1, dst1, p2, n3, t3 = lat.src[order3], lat.dst[order3], p2[order3], n3[order3], t3[order3]
        own_state = (n3 > 0) & (dst1 >= 2 * n)
        alone = np.flatnonzero(own_state)
        nodes = len(lat.unit)
        to = np.where(own_state, nodes + np.cumsum(own_state) - 1, dst1)
        by = alone[np.argsort(dst1[alone], kind="stable")]
        low = np.searchsorted(dst1[by], np.arange(nodes), "left")
        many = np.bincount(dst1[by], minlength=nodes)[src1]
        # For every arc: from the shared state of its source, then from each history that ends in it.
        left, right = by[spans(low[src1], many)], np.repeat(np.arange(len(src1)), many)
        seen3 = np.zeros(len(left), np.int64)
        ask = np.flatnonzero(seen2[order3][right] > 0)
        key3 = (lat.code[src1[left[ask]]] * wide + lat.code[src1[right[ask]]]) * wide + lat.code[dst1[right[ask]]]
        (seen3[ask],) = found(key3, triples[0], [triples[1]])
        by_hist = price.micro(price.mixed(seen3, n3[left], t3[left], p2[right]))
        # The start mark itself has the two start marks as its history.
        opening = np.flatnonzero(src1 < n)
        plain = p2.copy()
        key3 = (start * wide + start) * wide + lat.code[dst1[opening]]
        (first3,) = found(key3, triples[0], [triples[1]])
        plain[opening] = price.mixed(first3, ones(price.start[0])[src1[opening]], ones(price.start[1])[src1[opening]], p2[opening])
        place_of = np.cumsum(many + 1) - (many + 1)
        at = place_of[right] + 1 + np.arange(len(right)) - (np.cumsum(many) - many)[right]
        m = len(src1) + len(right)
        src, dst, cost = np.empty(m, np.int64), np.repeat(to, many + 1), np.empty(m, np.int64)
        src[place_of], src[at] = src1, nodes + (np.cumsum(own_state) - 1)[left]
        cost[place_of], cost[at] = price.micro(plain), by_hist
        cost += np.repeat(fine[order3], many + 1)
        level = np.repeat(lat.b[dst1], many + 1)
        node_of = np.concatenate([np.arange(nodes), dst1[alone]])
        total, back, rank = relax(nodes + len(alone), np.arange(n), level, src, dst, cost, own[node_of], best, sorted_in=True)
        finals, real = np.arange(n, 2 * n), node_of >= 2 * n
    unit, place = np.nonzero(total[finals] < np.iinfo(np.int64).max // 4)
    who, step, node = trace(finals[unit], place, back, rank, node_of, real)
    by = np.lexsort((-step, who))
    off = np.concatenate([[0], np.cumsum(np.bincount(who, minlength=len(unit)))]).astype(np.int32)
    syls = pa.ListArray.from_arrays(pa.array(off), names.take(pa.array(lat.code[node[by]])))
    return pa.RecordBatch.from_arrays([units.take(pa.array(unit)), pa.array(place.astype(np.int32) + 1), pa.array(total[finals[unit], place]), syls], ["unit", "place", "cost", "syls"])
