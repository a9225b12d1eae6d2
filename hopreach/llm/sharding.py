"""Sharding by vector bin packing: bytes, tokens and rows balanced jointly.

Equal texts form a group that stays in one shard, unless the group is larger than a
shard in bytes or rows: such a group is dealt over parts of ``1 / GRAIN`` of a shard.
Groups above ``1 / GRAIN`` of a shard (a bounded number, as are the parts) stand for
themselves; all others are hashed into cells, as many as ``CELLS`` whatever the corpus
holds. The driver places these items, largest first, each in the shard where the dot
product of the item's vector with the residual capacities is highest among those with
room (else the one with most room), and then moves items while that levels bytes, tokens
and rows together. Slots are gapless ranks in each shard, taken in two levels.

Defined cases: a null text has size 1 and belongs to the group of nulls; repeated rows
are rows of one group; an empty table gives no rows; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from hopreach.llm.common import materialize

SHARDS = 16
CELLS = 16_384
#: A group larger than a shard is split into parts of at most this fraction of one; a smaller
#: group above that fraction is placed by itself.
GRAIN = 4
#: What a difference in bytes, tokens and rows weighs when shards are levelled.
WEIGHTS = np.array([16.0, 1.0, 1.0])
#: A move that gains less (a full shard is 1) ends the levelling; every move gains as much, so it ends.
LEAST_GAIN = 1e-9
#: Rows ranked together in one window, about.
RANK_ROWS = 200_000


def place(items: np.ndarray, shards: int) -> np.ndarray:
    """The shard of each item (rows: bytes, tokens, rows)."""
    total = np.maximum(items.sum(axis=0), 1e-9)
    share = items / total * shards  # a full shard is 1 in each dimension
    residual = np.ones((shards, items.shape[1]))
    out = np.zeros(len(items), np.int64)
    for i in np.argsort(-share.max(axis=1), kind="stable").tolist():
        room = (residual >= share[i]).all(axis=1)
        score = residual @ share[i]
        if room.any():
            score = np.where(room, score, -np.inf)
        out[i] = int(score.argmax())
        residual[out[i]] -= share[i]
    return _levelled(out, share, shards)


def _levelled(where: np.ndarray, share: np.ndarray, shards: int) -> np.ndarray:
    """Move items from the fullest to the emptiest shard of a measure while that brings the
    shards closer on all measures together, squared and weighted by ``WEIGHTS``."""
    held = np.zeros((shards, share.shape[1]))
    np.add.at(held, where, share)
    while True:
        for measure in np.argsort(-(held.max(axis=0) - held.min(axis=0)) * WEIGHTS, kind="stable").tolist():
            high, low = int(held[:, measure].argmax()), int(held[:, measure].argmin())
            own = np.flatnonzero(where == high)
            # The weighted sum of squares after each move less that before, halved.
            change = (share[own] * (share[own] - (held[high] - held[low]))) @ WEIGHTS
            if len(own) and change.min() < -LEAST_GAIN:
                best = own[int(change.argmin())]
                where[best] = low
                held[high] -= share[best]
                held[low] += share[best]
                break
        else:
            return where


def shard(docs: DataFrame, shards: int = SHARDS) -> DataFrame:
    """(doc_id, size, tokens, text_crc32, shard, slot), a row for each document row."""
    text = F.col("text").cast("string")
    digest = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long").alias("size"),
        F.coalesce(F.regexp_count(text, F.lit(r"\S+")), F.lit(0)).cast("long").alias("tokens"),
        F.crc32(F.coalesce(text, F.lit("")).cast("binary")).alias("text_crc32"),
        F.xxhash64(text, F.md5(text)).alias("group"),
    )
    digest = materialize(digest.withColumn("cell", F.pmod("group", F.lit(CELLS)).cast("int")))
    whole = digest.agg(F.sum("size").alias("size"), F.count("*").alias("n")).first()
    if not whole.n:
        return digest.select("doc_id", "size", "tokens", "text_crc32", F.lit(0).alias("shard"), F.lit(0).cast("long").alias("slot"))
    groups = digest.groupBy("group", "cell").agg(F.sum("size").alias("size"), F.sum("tokens").alias("tokens"), F.count("*").alias("n"))
    weight = F.greatest(F.col("size") / F.lit(whole["size"]), F.col("n") / F.lit(whole.n))
    # At most 2 * shards * GRAIN groups can be large, and at most twice as many parts come of them.
    parts = F.when(weight * shards > 1, F.least(F.col("n"), F.ceil(weight * shards * GRAIN))).when(weight * shards * GRAIN > 1, 1).otherwise(0).cast("int")
    groups = materialize(groups.select("*", parts.alias("parts")))
    large = groups.where("parts > 0").collect()
    cells = groups.where("parts = 0").groupBy("cell").agg(*(F.sum(c).alias(c) for c in ("size", "tokens", "n"))).collect()
    items = [(r["size"], r.tokens, r.n) for r in cells]
    for r in large:
        items += [tuple(x / r.parts for x in (r["size"], r.tokens, r.n))] * r.parts
    where = place(np.array(items, float), shards).tolist()
    by_cell = {r.cell: s for r, s in zip(cells, where, strict=False)}
    rest, by_part, at = where[len(cells) :], [], 0
    for r in large:
        by_part += [(r.group, k, s) for k, s in enumerate(rest[at : at + r.parts])]
        at += r.parts
    spark = docs.sparkSession
    of_cell = F.broadcast(spark.createDataFrame([(c, by_cell.get(c, 0)) for c in range(CELLS)], "cell int, __cell_shard int"))
    of_part = F.broadcast(spark.createDataFrame(by_part, "group long, __part int, __part_shard int"))
    of_large = F.broadcast(spark.createDataFrame([(r.group, r.parts) for r in large], "group long, __parts int"))
    # Members of a large group go round its parts by their place in their input partition.
    turn = F.pmod(F.monotonically_increasing_id(), F.col("__parts").cast("long")).cast("int")
    dealt = digest.join(of_large, "group", "left").withColumn("__part", F.when(F.col("__parts").isNotNull(), turn))
    dealt = dealt.join(of_part, ["group", "__part"], "left").join(of_cell, "cell").withColumn("shard", F.coalesce("__part_shard", "__cell_shard"))
    # Rank in two levels: inside blocks of about RANK_ROWS rows, and of blocks inside a shard.
    blocks = max(1, int(whole.n // (shards * RANK_ROWS)) * 2)
    dealt = materialize(dealt.select("doc_id", "size", "tokens", "text_crc32", "shard", F.pmod(F.xxhash64("doc_id", F.monotonically_increasing_id()), F.lit(max(blocks, 16))).cast("int").alias("__block")))
    counts = dealt.groupBy("shard", "__block").agg(F.count("*").alias("n"))
    before = Window.partitionBy("shard").orderBy("__block").rowsBetween(Window.unboundedPreceding, -1)
    base = counts.select("shard", "__block", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("__base"))
    inside = Window.partitionBy("shard", "__block").orderBy("doc_id", "text_crc32")
    ranked = dealt.withColumn("__nth", F.row_number().over(inside))
    return ranked.join(base, ["shard", "__block"]).select("doc_id", "size", "tokens", "text_crc32", "shard", (F.col("__base") + F.col("__nth") - 1).alias("slot"))
