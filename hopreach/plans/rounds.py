"""Cutting lineage between rounds, and ranks without a global window."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable

import pandas as pd
from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hopreach.shipping import ship


def shared_folder(spark: SparkSession) -> str:
    """The folder of spark.checkpoint.dir. A session without one gets a temporary folder if
    it runs in one machine, else an error."""
    context = spark.sparkContext
    if not context._jsc.sc().getCheckpointDir().isDefined():
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if not folder and not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="hopreach-"))
    return context._jsc.sc().getCheckpointDir().get()


def settled(df: DataFrame) -> DataFrame:
    """``df`` computed once and read back from a table in the shared folder. Neither lineage
    nor the optimizer's constraints live on, which would grow with every round."""
    path = f"{shared_folder(df.sparkSession).rstrip('/')}/rounds-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def in_place(df: DataFrame) -> DataFrame:
    """``df`` computed once by a checkpoint, which keeps its partitions and their order."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def is_empty(df: DataFrame) -> bool:
    return not df.limit(1).count()


def ranked(df: DataFrame, *order: str, name: str = "rank", partitions: int | None = None) -> DataFrame:
    """``df`` with its place (from 0) in the order of the columns. Rows are range-partitioned
    and sorted inside partitions; only one count for each partition reaches the driver."""
    spark = df.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    parts = in_place(df.repartitionByRange(n, *order).sortWithinPartitions(*order))
    numbered = parts.withColumn("__id", F.monotonically_increasing_id())
    part = F.shiftright("__id", 33)
    counts = {r.part: r.n for r in numbered.groupBy(part.alias("part")).agg(F.count("*").alias("n")).collect()}
    base, total = [], 0
    for p in sorted(counts):
        base.append((p, total))
        total += counts[p]
    offsets = F.broadcast(spark.createDataFrame(base, "__part long, __base long"))  # a row for each partition
    local = F.col("__id") - F.shiftleft(F.col("__part"), 33)
    return numbered.withColumn("__part", part).join(offsets, "__part", "left").select(*df.columns, (F.col("__base") + local).alias(name))


def running_sum(df: DataFrame, value: str, *order: str, name: str = "before", partitions: int | None = None) -> DataFrame:
    """``df`` with the sum of ``value`` over all rows before it in the order of the columns.
    Sums run inside range partitions, so a key of any size is many tasks; one total for each
    partition reaches the driver."""
    spark = df.sparkSession
    n = partitions or int(spark.conf.get("spark.sql.shuffle.partitions"))
    parts = in_place(df.repartitionByRange(n, *order).withColumn("__part", F.spark_partition_id()))
    totals = {r["__part"]: r.total for r in parts.groupBy("__part").agg(F.sum(value).alias("total")).collect()}
    base, total = [], 0
    for p in sorted(totals):
        base.append((p, total))
        total += totals[p]
    offsets = F.broadcast(spark.createDataFrame(base, "__part int, __base long"))  # a row for each partition
    earlier = Window.partitionBy("__part").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    inside = parts.withColumn("__inside", F.coalesce(F.sum(value).over(earlier), F.lit(0)))
    return inside.join(offsets, "__part", "left").select(*df.columns, (F.col("__base") + F.col("__inside")).alias(name))


def laid_out(df: DataFrame, key: str) -> DataFrame:
    """``df`` dealt and sorted by ``key`` once, kept on the executors: joins on the key bring
    the other side only. A lost part is made again from what ``df`` was read from."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return df.repartition(n, key).sortWithinPartitions(key).persist(StorageLevel.MEMORY_AND_DISK)


def in_one_task(df: DataFrame, run: Callable[[pd.DataFrame], pd.DataFrame], schema: str) -> DataFrame:
    """``run`` over all rows at once. The caller has checked that they are few."""
    ship(df.sparkSession)

    def work(frames):
        whole = [f for f in frames if len(f)]
        if whole:
            yield run(pd.concat(whole, ignore_index=True))

    return df.repartition(1).mapInPandas(work, schema)
