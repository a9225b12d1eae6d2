"""The nearest vectors by cosine, exact for any number of vectors.

Equal vectors are one class: of its members only the ``k + 1`` smallest ids can be among the
nearest of anything, so copies cost a row each and never a pair. Classes are dealt into
blocks; every class meets every block in a task that holds one block and streams the rest.
A matrix product finds the candidates of a block with a margin for its rounding, and their
similarity is then computed term by term, in the order and the arithmetic of SQL's function.

Defined cases: ``vec_id`` is a key, a repeated row counts once; vectors of unlike lengths are
an error; similarity to a vector without length is NaN and comes first, to a null vector
null and last, as in SQL.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hopreach.plans.rounds import settled
from hopreach.shipping import ship

#: Similarities of a matrix product are within this of those computed term by term.
MARGIN = 1e-9
#: Rows of a matrix product, and columns of which only the largest is looked at for the bound.
ROWS, GROUP = 256, 32


class Block:
    """Vectors with their squared lengths; null ones are zeros."""

    def __init__(self, lists: pa.Array):
        lists = lists.combine_chunks() if isinstance(lists, pa.ChunkedArray) else lists
        self.null = np.asarray(lists.is_null())
        known = lists.drop_null()
        flat = np.asarray(known.flatten(), np.float64)
        width = len(flat) // len(known) if len(known) else 0
        if len(known) and (np.diff(known.offsets.to_numpy()) != width).any():
            raise ValueError("vectors of unlike lengths")
        self.rows = np.zeros((len(lists), width))
        self.rows[~self.null] = flat.reshape(-1, width) if width else 0
        self.squares = np.zeros(len(lists))
        for d in range(width):
            self.squares += self.rows[:, d] * self.rows[:, d]
        self.odd = ~self.null & ~((self.squares > 0) & (self.squares < np.inf))
        with np.errstate(all="ignore"):
            self.unit = self.rows / np.sqrt(self.squares)[:, None]
        self.unit[self.odd | self.null] = 0


def _far(a: Block, b: Block, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """The negated similarity of pairs: -inf where it is NaN, inf where it is null."""
    dot = np.zeros(len(i))
    with np.errstate(all="ignore"):
        for d in range(min(a.rows.shape[1], b.rows.shape[1])):
            dot += a.rows[i, d] * b.rows[j, d]
        far = -np.clip(dot / np.sqrt(a.squares[i] * b.squares[j]), -1, 1)
    far[np.isnan(far)] = -np.inf
    far[a.null[i] | b.null[j]] = np.inf
    return far


def _best(a: Block, b: Block, sizes: np.ndarray, firsts: np.ndarray, ids: np.ndarray, keep: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row of a, far, id): the ``keep`` nearest members of b's classes for each row of a."""
    if a.rows.shape[1] != b.rows.shape[1] and not (a.null.all() or b.null.all()):
        raise ValueError("vectors of unlike lengths")
    near = a.unit @ b.unit.T if a.rows.shape[1] == b.rows.shape[1] else np.zeros((len(a.null), len(b.null)))
    near[:, b.odd] = near[a.odd] = 9
    near[:, b.null] = near[a.null] = -9
    width = near.shape[1] // GROUP
    # Of the largest of each group the ``keep``-th is a bound that no nearest one is below.
    most = near[:, : width * GROUP].reshape(len(near), GROUP, width).max(axis=1) if width > keep else near
    least = np.partition(most, -keep, axis=1)[:, -keep] if near.shape[1] > keep else near.min(axis=1)
    i, j = np.divmod(np.flatnonzero(near >= least[:, None] - MARGIN), near.shape[1])
    far, n = _far(a, b, i, j), sizes[j]
    i, far = np.repeat(i, n), np.repeat(far, n)
    dst = ids[np.arange(n.sum()) + np.repeat(firsts[j] - (np.cumsum(n) - n), n)]
    order = np.lexsort((dst, far, i))
    i, far, dst = i[order], far[order], dst[order]
    opens = np.searchsorted(i, i)
    kept = np.arange(len(i)) - opens < keep
    return i[kept], far[kept], dst[kept]


def nearest(vectors: DataFrame, k: int, block: int) -> DataFrame:
    """(src, dst): the ``k`` nearest others of each of ``vectors`` (vec_id, e), ties by id."""
    keep = k + 1
    ship(vectors.sparkSession)
    rows = settled(vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "e").where("vec_id is not null").distinct())
    by_id = Window.partitionBy("e").orderBy("vec_id")
    few = rows.withColumn("nth", F.row_number().over(by_id)).where(F.col("nth") <= keep)
    classes = settled(few.groupBy("e").agg(F.array_sort(F.collect_list("vec_id")).alias("ids")).select(F.get("ids", F.lit(0)).alias("rep"), "e", "ids"))
    blocks = max(1, -(-classes.count() // block))
    own = classes.select(F.pmod(F.xxhash64("rep"), F.lit(blocks)).cast("int").alias("at"), F.lit(0).alias("side"), "rep", "e", "ids")
    every = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    asked = classes.select(every.alias("at"), F.lit(1).alias("side"), "rep", "e", F.lit(None).cast("array<long>").alias("ids"))
    dealt = own.union(asked).repartition(blocks, "at").sortWithinPartitions("at", "side")

    def meet(batches):
        at, held, block = None, [], None
        for batch in batches:
            ats = batch.column("at").to_numpy()
            for lo, hi in zip(cuts := np.flatnonzero(np.r_[True, ats[1:] != ats[:-1]]), [*cuts[1:], len(ats)], strict=True):
                if ats[lo] != at:
                    at, held, block = ats[lo], [], None
                part = batch.slice(lo, hi - lo)
                split = int(np.searchsorted(part.column("side").to_numpy(), 1))
                if split:
                    held.append(part.slice(0, split))
                if split == part.num_rows or not held:
                    continue
                if block is None:
                    whole = pa.Table.from_batches(held)
                    lists = whole.column("ids").combine_chunks()
                    ends = lists.offsets.to_numpy().astype(np.int64)
                    block = Block(whole.column("e")), np.diff(ends), ends[:-1] - ends[0], lists.flatten().to_numpy()
                for start in range(split, part.num_rows, ROWS):
                    some = part.slice(start, ROWS)
                    i, far, dst = _best(Block(some.column("e")), *block, keep)
                    yield pa.RecordBatch.from_arrays([some.column("rep").take(pa.array(i)), pa.array(far), pa.array(dst)], ["rep", "far", "dst"])

    met = dealt.mapInArrow(meet, "rep long, far double, dst long")
    order = Window.partitionBy("rep").orderBy("far", "dst")
    best = met.withColumn("nth", F.row_number().over(order)).where(F.col("nth") <= keep)
    lists = best.groupBy("rep").agg(F.array_sort(F.collect_list(F.struct("nth", "dst"))).alias("best"))
    # Met by a hash: an equality of arrays alone is not planned as a key.
    reps = classes.select(F.xxhash64("e").alias("h"), "rep", F.col("e").alias("f"))
    members = rows.withColumn("h", F.xxhash64("e")).join(reps, "h").where(F.col("e").eqNullSafe(F.col("f"))).select("vec_id", "rep")
    others = F.filter("best", lambda b: b["dst"] != F.col("vec_id"))
    return members.join(lists, "rep").select(F.col("vec_id").alias("src"), F.explode(F.slice(others, 1, k)).alias("b")).select("src", F.col("b.dst").alias("dst"))
