"""Edge lists in files, and answers to files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def read_text(spark: SparkSession, path: str, comment: str = "#") -> DataFrame:
    """(src, dst) as strings from lines of two words; empty and comment lines are skipped,
    further words are ignored, a line of one word has a null dst."""
    lines = spark.read.text(path).select(F.trim("value").alias("line")).where((F.col("line") != "") & ~F.startswith("line", F.lit(comment)))
    words = F.split("line", r"\s+")
    return lines.select(F.get(words, F.lit(0)).alias("src"), F.get(words, F.lit(1)).alias("dst"))


def read_csv(spark: SparkSession, path: str, sep: str = ",", header: bool = False, comment: str | None = "#") -> DataFrame:
    return spark.read.schema("src string, dst string").option("sep", sep).option("header", header).option("comment", comment or "").csv(path)


def read_json(spark: SparkSession, path: str, src: str = "src", dst: str = "dst") -> DataFrame:
    return spark.read.schema(f"`{src}` string, `{dst}` string").json(path).toDF("src", "dst")


def read_orc(spark: SparkSession, path: str, src: str = "src", dst: str = "dst") -> DataFrame:
    return spark.read.orc(path).select(F.col(src).alias("src"), F.col(dst).alias("dst"))


def write_answers(answers: DataFrame, path: str, kind: str = "parquet", mode: str = "errorifexists") -> None:
    """Answers as parquet, csv or json files."""
    writer = answers.write.mode(mode)
    {"parquet": writer.parquet, "csv": lambda p: writer.option("header", True).csv(p), "json": writer.json}[kind](path)
