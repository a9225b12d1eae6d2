"""SimHash near-duplicates through a byte-position inverted index with count filtering.

Two 64-bit fingerprints at most 4 bits apart differ in at most 4 of their 8 bytes, so at
least 4 positional bytes are equal: the guaranteed minimum. A posting key is not one
positional byte (256 values: the lists grow with the square of the corpus) but three of
them at once, for 20 position triples chosen so that any 4 of the 8 positions contain
one. Pairs that meet under a key have their shared positional bytes tallied, those below
4 go, the rest is verified by counting differing bits.

A key that more than ``dense`` different fingerprints share is resolved without pairs:
its fingerprints send themselves to all points within 2 bits. Two fingerprints within 4
bits meet at such a point and any two that meet there are within 4 bits, so linking each
point's visitors to the smallest of them loses no link; a point has at most 2,081 visitors.

Copies share a fingerprint and are one vertex; classes are found by contracting links,
with a shared-folder table for each round.

Defined cases: null and wordless texts have fingerprint zero; a null doc_id never becomes
a component id unless its class has no other (then the id is null); repeated rows give
repeated result rows; extra columns are ignored.
"""

from __future__ import annotations

from itertools import combinations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from hopreach.llm.common import column, map_arrow, materialize, release

SHINGLE_WORDS = 4
SEED = 42
MAX_BITS = 4
#: Fingerprints under one key above which pairs are no longer enumerated (a cost switch; results are equal).
DENSE = 1024


def fingerprint(text: str | None, shingle_words: int = SHINGLE_WORDS) -> int:
    """Signed 64-bit SimHash of one text."""
    words = (text or "").encode("utf-8").lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words])
    n = max(1, len(words) - shingle_words + 1)
    starts = np.concatenate([[0], ends[: n - 1]]).tolist()
    stops = (ends[len(words) - n :] - 1).tolist()
    digest = xxhash.xxh64_intdigest
    hashes = np.fromiter((digest(joined[a:b], SEED) for a, b in zip(starts, stops, strict=True)), np.uint64, n)
    total = np.zeros(64, np.int64)
    for i in range(0, n, 1 << 16):
        block = hashes[i : i + (1 << 16)]
        total += np.unpackbits(block.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(total * 2 > n, bitorder="little").view(np.int64)[0])


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id long, text_key long, fp long), a row for each document row."""

    def step(run):
        fps = [fingerprint(t) for t in run.column("text").to_pylist()]
        return pa.RecordBatch.from_arrays([run.column("doc_id"), run.column("text_key"), pa.array(fps, pa.int64())], ["doc_id", "text_key", "fp"])

    text = F.col("text").cast("string").alias("text")
    return map_arrow(docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("text_key"), text), lambda: step, "doc_id long, text_key long, fp long")


def triples() -> list[tuple[int, int, int]]:
    """Position triples such that any 4 of 8 positions contain one of them."""
    parts = [(0, 1, 2), (3, 4, 5), (6, 7)]
    out = [t for p in parts for t in combinations(p, 3)]
    for i, p in enumerate(parts):
        out += [(*pair, x) for pair in combinations(p, 2) for x in parts[(i + 1) % 3]]
    return out


def _byte(fp: Column, at: int) -> Column:
    return F.shiftrightunsigned(fp, 8 * at).bitwiseAND(F.lit(255))


def _keys(fp: Column) -> Column:
    """The posting keys: number of the triple above its three bytes."""
    out = []
    for i, t in enumerate(triples()):
        key = F.lit(i << 24).cast("long")
        for k, at in enumerate(t):
            key = key.bitwiseOR(F.shiftleft(_byte(fp, at), 16 - 8 * k))
        out.append(key)
    return F.array(*out)


def _first_triple() -> Column:
    """For each set of equal positions (as bits), the first triple inside it: a pair that
    meets under several keys is taken under that one only."""
    masks = [sum(1 << at for at in t) for t in triples()]
    return F.array(*(F.lit(next((i for i, m in enumerate(masks) if m & equal == m), -1)) for equal in range(256)))


def links(vertices: DataFrame, dense: int = DENSE) -> DataFrame:
    """Links (a, b), a < b, between different fingerprints of ``vertices`` (fp, distinct)
    whose classes are those of all pairs within ``MAX_BITS``."""
    postings = vertices.select("fp", F.explode(_keys(F.col("fp"))).alias("key"))
    sizes = materialize(postings.groupBy("key").agg(F.count("*").alias("n")).where("n > 1"))
    shared = postings.join(sizes, "key")
    left = shared.where(F.col("n") <= dense).select("key", F.col("fp").alias("a"))
    right = left.select("key", F.col("a").alias("b"))
    differ = F.col("a").bitwiseXOR(F.col("b"))
    equal = sum((F.when(_byte(differ, i) == 0, 1 << i).otherwise(0) for i in range(8)), F.lit(0))
    met = left.join(right, "key").where((F.col("a") < F.col("b")) & (F.bit_count(equal) >= 8 - MAX_BITS) & (F.bit_count(differ) <= MAX_BITS) & (F.element_at(_first_triple(), equal + 1) == F.shiftrightunsigned("key", 24)))
    pairs = met.select("a", "b")
    if not sizes.where(F.col("n") > dense).limit(1).count():
        return pairs
    flips = [0, *(1 << i for i in range(64)), *((1 << i) | (1 << j) for i, j in combinations(range(64), 2))]
    masks = F.array(*(F.lit(int(np.array(m, np.uint64).view(np.int64))) for m in flips))
    crowded = shared.where(F.col("n") > dense).select("fp").distinct()
    spread = crowded.select("fp", F.explode(masks).alias("mask")).select("fp", F.col("fp").bitwiseXOR(F.col("mask")).alias("point"))
    points = spread.groupBy("point").agg(F.collect_list("fp").alias("fps"), F.min("fp").alias("a")).where(F.size("fps") > 1)
    stars = points.select("a", F.explode("fps").alias("b")).where("a != b")
    return pairs.union(stars).distinct()


def _roots(parents: DataFrame) -> DataFrame:
    """(v, up) with ``up`` at the top of each chain of parents, by pointer doubling."""
    while True:
        above = parents.select(F.col("v").alias("up"), F.col("up").alias("top"))
        after = materialize(parents.join(above, "up", "left").select("v", F.coalesce("top", "up").alias("top"), "up"))
        moved = after.where("top != up").limit(1).count()
        release(parents)
        parents = materialize(after.select("v", F.col("top").alias("up"))) if moved else after.select("v", F.col("top").alias("up"))
        if not moved:
            return parents
        release(after)


def classes(edges: DataFrame) -> DataFrame:
    """(v, root): the smallest vertex reachable over the undirected ``edges`` (a, b).

    Each round every vertex points to the smallest vertex beside it, chains of pointers
    are followed to their ends, and the edges are contracted to those ends: at least half
    of the vertices that still have edges go, and a dense group is one vertex at once."""
    edges, labels = materialize(edges), None
    while True:
        beside = edges.select(F.col("a").alias("v"), F.col("b").alias("u")).union(edges.select("b", "a"))
        tops = _roots(materialize(beside.groupBy("v").agg(F.min("u").alias("u")).select("v", F.least("v", "u").alias("up"))))
        step = tops if labels is None else labels.join(tops.withColumnRenamed("v", "root"), "root", "left").select("v", F.coalesce("up", "root").alias("up"))
        named = materialize(step.select("v", F.col("up").alias("root")))
        ends = [tops.select(F.col("v").alias(c), F.col("up").alias(f"{c}_top")) for c in ("a", "b")]
        moved = edges.join(ends[0], "a").join(ends[1], "b").where("a_top != b_top")
        left = materialize(moved.select(F.least("a_top", "b_top").alias("a"), F.greatest("a_top", "b_top").alias("b")).distinct())
        if labels is not None:
            release(labels)
        release(edges)
        edges, labels = left, named
        if not edges.limit(1).count():
            return labels


def _classified(docs: DataFrame, dense: int) -> DataFrame:
    """Document rows with the root of their class and its smallest doc_id."""
    found = materialize(fingerprints(docs))
    vertices = materialize(found.groupBy("fp").agg(F.min("doc_id").alias("least")))
    roots = classes(links(vertices.select("fp"), dense))
    rooted = materialize(vertices.join(roots.withColumnRenamed("v", "fp"), "fp", "left").select("fp", "least", F.coalesce("root", "fp").alias("root")))
    ids = rooted.groupBy("root").agg(F.min("least").alias("component_id"))
    named = rooted.join(ids, "root").select("fp", "root", "component_id")
    return found.join(named, "fp")


def near_duplicates(docs: DataFrame, dense: int = DENSE) -> DataFrame:
    """(doc_id, fp, component_id) for each document row."""
    return _classified(docs, dense).select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, dense: int = DENSE) -> DataFrame:
    """One row of each class, with all columns: the one of smallest doc_id (null last),
    then smallest hash of its text; of rows equal in both, any one."""
    # Rows travel as one column: no name of theirs can meet the two keys beside it.
    whole = docs.select(F.struct(*(column(docs, c) for c in docs.columns)).alias("row"), F.coalesce(column(docs, "doc_id").cast("long"), F.lit(9_223_372_036_854_775_807)).alias("ord"), F.xxhash64(column(docs, "text").cast("string")).alias("text_key"))
    rows = materialize(_classified(docs, dense).select("root", F.coalesce("doc_id", F.lit(9_223_372_036_854_775_807)).alias("ord"), "text_key"))
    chosen = rows.groupBy("root").agg(F.min(F.struct("ord", "text_key")).alias("r")).select("r.*")
    kept = whole.join(chosen, ["ord", "text_key"], "left_semi")
    repeated = rows.groupBy("ord", "text_key").agg(F.count("*").alias("n")).where("n > 1").drop("n")
    if repeated.limit(1).count():
        once = kept.join(repeated, ["ord", "text_key"], "left_semi").dropDuplicates(["ord", "text_key"])
        kept = kept.join(repeated, ["ord", "text_key"], "left_anti").unionByName(once)
    return kept.select("row.*")
