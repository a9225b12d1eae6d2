"""From raw documents to packed training sequences, one operator a stage.

Every stage takes (spark, docs, sf_dir) and returns a DataFrame; run() writes each result
as Parquet in the shared folder and reads it again as the next stage's documents.

1. quality: documents the line classifier scores below 0.3 go.
2. line_dedup: later repeated runs are deleted; n_chars follows; a document that loses all
   its words goes.
3. near_dedup: one document of each SimHash class stays.
4. decontaminate: documents with a passage of the benchmark go.
5. pack: what is left becomes sequences of at most 2048 tokens.

Null texts pass quality as empty lines, count as empty near-duplicates of each other, and
are packed as an end token. Columns beyond those of documents pass through stages 1 to 4.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from hopreach.llm import decontaminate, line_dedup, line_quality, packing, simhash
from hopreach.llm.common import materialize


def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    model = line_quality.train(docs, labels, teach=F.crc32(F.col("doc_id").cast("string").cast("binary")) % 5 != 0)
    return line_quality.keep_good(docs, model)


def dedup_lines(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    out = line_dedup.deduplicate(docs).where((F.col("__n_removed") == 0) | F.col("text").rlike(r"\S"))
    size = F.length("text").cast(docs.schema["n_chars"].dataType) if "n_chars" in docs.columns else None
    return out.select(*(F.when(F.col("__n_removed") > 0, size).otherwise(F.col(c)).alias(c) if c == "n_chars" else F.col(c) for c in docs.columns))


def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return simhash.keep_one(docs)


def clean(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    return decontaminate.clean_documents(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


def pack(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    digest = {"ids_crc32": lambda ids: zlib.crc32(ids.astype("<u4").tobytes())}
    return packing.pack(docs, digests=digest, keep_ids=False)


STAGES = [("quality", quality), ("line_dedup", dedup_lines), ("near_dedup", near_dedup), ("decontaminate", clean), ("pack", pack)]

#: Model scores, fingerprints and token ids are beyond SQL; tests hold the stages against brute force.
ORACLE_SQL = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    for _, stage in STAGES:
        docs = materialize(stage(spark, docs, sf_dir))
    return docs


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {"pipeline": run}


def oracle_sql() -> dict[str, str]:
    return {"pipeline": ORACLE_SQL} if ORACLE_SQL else {}
