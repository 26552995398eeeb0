"""Reading and writing pair files: tab-separated, CSV, JSON, ORC, text scores; partitioned and bucketed tables; round trips."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.plans.staging import scratch

PAIR = "pair_id long, src string, tgt string"


def read_pairs(spark: SparkSession, path: str, form: str = "parquet") -> DataFrame:
    """Pairs by an explicit schema; bad rows of text formats go to a column of their own, not away."""
    if form == "tsv":  # one pair per line, source and target with a tab between, numbered by place in the file
        rows = spark.read.text(path).select(F.monotonically_increasing_id().alias("pair_id"), F.split("value", "\t", 2).alias("p"))
        return rows.select("pair_id", F.get("p", F.lit(0)).alias("src"), F.get("p", F.lit(1)).alias("tgt"))
    reader = spark.read.schema(PAIR + (", _bad string" if form in ("csv", "json") else ""))
    if form in ("csv", "json"):
        reader = reader.option("columnNameOfCorruptRecord", "_bad").option("mode", "PERMISSIVE")
    if form == "csv":
        reader = reader.option("header", True).option("multiLine", True).option("escape", '"')
    return reader.format(form).load(path)


def write_pairs(df: DataFrame, path: str, form: str = "parquet", partition: str | None = None) -> None:
    w = df.write.mode("overwrite")
    if partition:
        w = w.partitionBy(partition)
    if form == "tsv":
        clean = lambda c: F.regexp_replace(c, r"[\t\r\n]", " ")
        df.select(F.concat_ws("\t", clean("src"), clean("tgt")).alias("value")).write.mode("overwrite").text(path)
    elif form == "csv":
        w.option("header", True).option("escape", '"').csv(path)
    else:
        w.format(form).save(path)


def write_scores(df: DataFrame, path: str, score: str = "score") -> None:
    """One score per line in the order of pair_id, across files in name order."""
    n = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    df.repartitionByRange(n, "pair_id").sortWithinPartitions("pair_id").select(F.col(score).cast("string").alias("value")).write.mode("overwrite").text(path)


def write_bucketed(df: DataFrame, table: str, key: str, buckets: int = 8) -> None:
    """A table dealt out by ``key``: later joins and dedups on it need no exchange."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(table)


def round_trip(df: DataFrame, form: str, partition: str | None = None) -> DataFrame:
    path = scratch(df.sparkSession, form)
    write_pairs(df, path, form, partition)
    back = df.sparkSession.read.schema(df.schema).parquet(path) if partition else read_pairs(df.sparkSession, path, form)
    return back.drop("_bad")
