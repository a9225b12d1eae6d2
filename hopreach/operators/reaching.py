"""Distances from many sources at once, where a task can hold the edges.

The edges are packed once and sent to every worker. A task takes a block of sources, one bit
of a row for each, and searches to the end by itself: no round is written or exchanged,
however many there are and however many pairs they meet. Rows of few vertices are pushed along
their out-edges; where many vertices have news, all rows are pulled from their in-neighbours.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from hopreach.plans.rounds import ranked
from hopreach.shipping import ship

#: A task holds at most so many edges (12 bytes each) and vertices (32 bytes a word of sources).
MOST_EDGES, MOST_VERTICES = 1 << 21, 1 << 19
#: Words of 64 sources in a block: for counts, and for pairs, whose distances are held too.
COUNT_WORDS, PAIR_WORDS = 8, 4
#: In-edges of a vertex that are pulled one after the other; those beyond are added up in runs.
LEVELS = 16
#: Rows of a batch of pairs.
ROWS = 1 << 17
FULL = np.uint64(0xFFFFFFFFFFFFFFFF)


class Packed:
    """Edges over vertices numbered by falling in-degree: ``heads`` by source from ``starts``,
    and by target the sources of each target's first, second, ... in-edge."""

    def __init__(self, src: np.ndarray, dst: np.ndarray):
        ids, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
        ends, n, m = ends.reshape(-1), len(ids), len(src)
        by_degree = np.argsort(-np.bincount(ends[m:], minlength=n), kind="stable")
        self.names = ids[by_degree]
        self.sorted, self.places = ids, np.empty(n, np.int32)
        self.places[by_degree] = np.arange(n, dtype=np.int32)
        s, d = self.places[ends[:m]], self.places[ends[m:]]
        order = np.argsort(s, kind="stable")
        self.starts, self.heads = np.searchsorted(s[order], np.arange(n + 1)), d[order]
        order = np.argsort(d, kind="stable")
        s, d = s[order], d[order]
        nth = np.arange(m) - np.searchsorted(d, d)
        self.levels = [x for x in (s[nth == i] for i in range(LEVELS)) if len(x)]
        self.tails, more = s[nth >= LEVELS], d[nth >= LEVELS]
        self.opens = np.flatnonzero(np.r_[True, more[1:] != more[:-1]]) if len(more) else np.empty(0, np.int64)
        self.targets = more[self.opens]

    def find(self, vids: np.ndarray) -> np.ndarray:
        """The numbers of those of ``vids`` that have an edge; -1 for others."""
        at = np.minimum(np.searchsorted(self.sorted, vids), len(self.sorted) - 1)
        return np.where(self.sorted[at] == vids, self.places[at], -1)


class Search:
    """Searches over ``graph`` from blocks of up to 64 * ``words`` sources, one after the other."""

    def __init__(self, graph: Packed, words: int):
        self.graph, self.words = graph, words
        shape = len(graph.names), words
        self.front, self.met, self.part = np.zeros(shape, np.uint64), np.zeros(shape, np.uint64), np.empty(shape, np.uint64)
        self.unseen = np.full(shape, FULL)

    def run(self, sources: np.ndarray, k: int | None) -> Iterator[tuple[int, int, np.ndarray | None, np.ndarray]]:
        """(hop, pairs, rows, bits) of each hop: the vertices met and the sources they are new
        to; ``rows`` is None where ``bits`` has all vertices. Bits are in the order of ``sources``."""
        g, at = self.graph, np.arange(len(sources))
        at, start = at[sources >= 0], sources[sources >= 0]
        one = np.uint64(1) << (at % 64).astype(np.uint64)
        self.front[start, at // 64] |= one
        self.unseen[start, at // 64] &= ~one
        rows: np.ndarray | None = np.unique(start)
        touched, whole, hop = [rows], False, 0
        while k is None or hop < k:
            if rows is None or (g.starts[rows + 1] - g.starts[rows]).sum() * 8 > len(g.heads):
                rows, whole = None, True
                bits = self._pull()
            else:
                rows, bits = self._push(rows)
                touched.append(rows)
            pairs = int(np.bitwise_count(bits).sum(dtype=np.int64))
            if not pairs:
                break
            hop += 1
            yield hop, pairs, rows, bits
            if rows is None and pairs * 8 < len(g.names):
                rows = np.flatnonzero(bits.any(axis=1))
        if whole:
            self.front.fill(0)
            self.unseen.fill(FULL)
        for some in touched:
            self.front[some], self.unseen[some] = 0, FULL

    def _pull(self) -> np.ndarray:
        g, n = self.graph, len(self.graph.levels[0])
        for i, tails in enumerate(g.levels):
            to = (self.part if i else self.met)[: len(tails)]
            np.take(self.front, tails, axis=0, out=to, mode="clip")
            if i:
                np.bitwise_or(self.met[: len(tails)], to, out=self.met[: len(tails)])
        if len(g.tails):
            self.met[g.targets] |= np.bitwise_or.reduceat(self.front[g.tails], g.opens, axis=0)
        met, unseen = self.met[:n], self.unseen[:n]
        np.bitwise_and(met, unseen, out=met)
        np.bitwise_xor(unseen, met, out=unseen)
        # Vertices without an in-edge come last and are in front only at the start.
        self.front[n:] = self.met[n:] = 0
        self.front, self.met = self.met, self.front
        return self.front

    def _push(self, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        g = self.graph
        n = g.starts[rows + 1] - g.starts[rows]
        heads = g.heads[np.arange(n.sum()) + np.repeat(g.starts[rows] - (np.cumsum(n) - n), n)]
        order = np.argsort(heads, kind="stable")
        heads, bits = heads[order], self.front[np.repeat(rows, n)[order]]
        self.front[rows] = 0
        if not len(heads):
            return heads, bits
        opens = np.flatnonzero(np.r_[True, heads[1:] != heads[:-1]])
        to = heads[opens]
        bits = np.bitwise_or.reduceat(bits, opens, axis=0) & self.unseen[to]
        some = bits.any(axis=1)
        to, bits = to[some], bits[some]
        self.front[to] = bits
        self.unseen[to] ^= bits
        return to, bits


def _pairs(search: Search, sources: np.ndarray, k: int | None) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """(nth source, vertex, hops) of all pairs of a block. Distances are held as binary numbers,
    a table of bits for each digit."""
    digits: list[np.ndarray] = []
    for hop, _, rows, bits in search.run(sources, k):
        while hop >> len(digits):
            digits.append(np.zeros_like(search.unseen))
        for i, digit in enumerate(digits):
            if hop >> i & 1:
                if rows is None:
                    np.bitwise_or(digit, bits, out=digit)
                else:
                    digit[rows] |= bits
    if not digits:
        return
    kind = np.min_scalar_type((1 << len(digits)) - 1)
    for word in range(search.words):
        own = [np.ascontiguousarray(digit[:, word]) for digit in digits]
        met = own[0].copy()
        for digit in own[1:]:
            met |= digit
        rows = np.flatnonzero(met)
        if not len(rows):
            continue
        hops = np.zeros((64, len(rows)), kind)
        for i, digit in enumerate(own):
            told = np.unpackbits(digit[rows].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").T
            hops |= told.astype(kind) << kind.type(i)
        step = max(1, ROWS // int((hops != 0).sum(axis=1).max()))
        for lo in range(0, 64, step):
            nth, at = np.nonzero(hops[lo : lo + step])
            if len(nth):
                yield nth + (64 * word + lo), rows[at], hops[lo + nth, at]


def packed(edges: DataFrame, backward: bool = False) -> Broadcast | None:
    """The edges (src, dst), or those turned round, for all workers; None if a task should not
    hold so many."""
    known = edges.where("src is not null and dst is not null").select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
    if known.limit(MOST_EDGES + 1).count() > MOST_EDGES:
        return None
    rows = known.toArrow()  # the count above bounds them
    src, dst = (np.asarray(rows.column(c).combine_chunks(), np.int64) for c in ("src", "dst"))
    if not len(src):
        src = dst = np.zeros(1, np.int64)  # a loop meets nobody
    graph = Packed(dst, src) if backward else Packed(src, dst)
    if len(graph.names) > MOST_VERTICES:
        return None
    return edges.sparkSession.sparkContext.broadcast(graph)


def _by_blocks(graph: Broadcast, sources: DataFrame, words: int, tell: Callable[[Search, np.ndarray], Iterator[pa.RecordBatch]], schema: str) -> DataFrame:
    """What ``tell`` makes of each block of sources (vid), neighbours by number together."""
    ship(sources.sparkSession)
    dealt = ranked(sources.select(F.col("vid").cast("long").alias("vid")).where("vid is not null").distinct(), "vid", name="at")
    blocks = max(1, -(-dealt.count() // (64 * words)))
    block = F.expr(f"cast(at div {64 * words} as int)")
    tasks = min(blocks, 1 << 12)

    def work(batches):
        held = [b for b in batches if b.num_rows]
        if not held:
            return
        rows = pa.Table.from_batches(held).sort_by("at")
        vids, of = rows.column("vid").to_numpy(), rows.column("at").to_numpy() // (64 * words)
        search = Search(graph.value, words)
        cuts = np.flatnonzero(np.r_[True, of[1:] != of[:-1]])
        for lo, hi in zip(cuts, [*cuts[1:], len(of)], strict=True):
            yield from tell(search, vids[lo:hi])

    return dealt.repartitionById(tasks, block % tasks).mapInArrow(work, schema)


def counts(graph: Broadcast, sources: DataFrame, k: int | None) -> list[tuple[int, int]]:
    """(hop, pairs) for each hop up to k (null: the last) that meets a new pair."""

    def tell(search: Search, vids: np.ndarray) -> Iterator[pa.RecordBatch]:
        told = [(hop, pairs) for hop, pairs, _, _ in search.run(search.graph.find(vids), k)]
        yield pa.RecordBatch.from_pylist([{"hop": hop, "pairs": pairs} for hop, pairs in told], pa.schema([("hop", pa.int32()), ("pairs", pa.int64())]))

    rows = _by_blocks(graph, sources, COUNT_WORDS, tell, "hop int, pairs long").groupBy("hop").agg(F.sum("pairs").alias("pairs")).collect()  # a row for each distance
    return sorted((r.hop, r.pairs) for r in rows)


def pairs(graph: Broadcast, sources: DataFrame, k: int | None) -> DataFrame:
    """(s, t, hops): all that is at most k hops after each source (k null: however far), without
    the source itself. Pairs are told as they are found and not kept."""

    def tell(search: Search, vids: np.ndarray) -> Iterator[pa.RecordBatch]:
        for nth, at, hops in _pairs(search, search.graph.find(vids), k):
            yield pa.RecordBatch.from_arrays([pa.array(vids[nth]), pa.array(search.graph.names[at]), pa.array(hops.astype(np.int32))], ["s", "t", "hops"])

    return _by_blocks(graph, sources, PAIR_WORDS, tell, "s long, t long, hops int")
