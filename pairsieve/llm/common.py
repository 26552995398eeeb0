"""What the corpus operators share: tables, scratch folders, staged results and skew-safe joins.

Staged results are Parquet tables in the folder that the cluster names in ``spark.checkpoint.dir``; no step keeps
data in an executor's own folder, so a lost executor costs a retry and nothing more.
"""

from __future__ import annotations

import tempfile
import uuid
from contextlib import contextmanager

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Drops the shuffle files of a finished write at once instead of when the driver next collects garbage.
CLEANUP = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
#: A key is heavy when it holds more than this share of all rows; at most 1 / HEAVY_SHARE keys can be.
HEAVY_SHARE = 0.001


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch(spark: SparkSession, label: str) -> str:
    """A fresh path under the shared checkpoint folder; where none is set, a local one for a local master (tests) and an error else."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = f"{tempfile.gettempdir()}/checkpoints"
    return f"{base.rstrip('/')}/pairsieve-{label}-{uuid.uuid4().hex}"


@contextmanager
def settings(spark: SparkSession, **conf: str):
    """Runtime settings (dots written as __) for the block; the old values come back after it."""
    conf = {k.replace("__", "."): v for k, v in conf.items()}
    old = {k: spark.conf.get(k, None) for k in conf}
    for k, v in conf.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in old.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


def stage(df: DataFrame, label: str, codec: str = "zstd") -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage and survives lost executors."""
    spark = df.sparkSession
    path = scratch(spark, label)
    with settings(spark, **{CLEANUP.replace(".", "__"): "true"}):
        df.write.option("compression", codec).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def arrow_batches(spark: SparkSession, rows: int) -> None:
    """Rows in an Arrow batch to Python from here on; texts are long, so far fewer than Spark's 10,000."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))


#: Rows of a table of plain ids that may be broadcast.
SMALL_ROWS = 1_000_000


def join_small(rows: DataFrame, ids: DataFrame, on: list[str], how: str, condition: Column | None = None) -> DataFrame:
    """``rows`` joined to ``ids`` (staged, a few numbers a row): broadcast up to SMALL_ROWS counted rows, else a merge join."""
    ids = F.broadcast(ids) if ids.count() <= SMALL_ROWS else ids.hint("merge")
    return rows.join(ids, on if condition is None else condition, how)


def free_name(df: DataFrame, name: str) -> str:
    """``name`` with as many underscores as make it differ from all columns of ``df``."""
    taken = {c.lower() for c in df.columns}
    while name.lower() in taken:
        name = f"_{name}"
    return name


def heavy_keys(rows: DataFrame, key: list[str], total: int, share: float = HEAVY_SHARE, least: int = 64) -> DataFrame:
    """Keys with more than ``share`` of ``total`` rows: at most 1/share of them, so they may be broadcast."""
    return rows.groupBy(*key).agg(F.count(F.lit(1)).alias("n_key")).filter(F.col("n_key") > max(least, int(total * share)))


def join_skewed(rows: DataFrame, table_: DataFrame, key: list[str], total: int, how: str = "inner", heavy: DataFrame | None = None) -> DataFrame:
    """``rows`` joined to ``table_``, which is unique on ``key`` and has small rows.

    Rows of heavy keys meet a broadcast of those keys' entries (at most 1/HEAVY_SHARE of them, whatever the data);
    all others meet the rest in an ordinary shuffled join, in which no key exceeds HEAVY_SHARE of the rows.
    """
    heavy = heavy_keys(rows, key, total) if heavy is None else heavy
    heavy = stage(heavy.select(*key), "heavy")
    hot = F.broadcast(heavy)
    few = table_.join(hot, key, "left_semi")
    return rows.join(hot, key, "left_semi").join(F.broadcast(few), key, how).unionByName(
        rows.join(hot, key, "left_anti").join(table_.join(hot, key, "left_anti").hint("merge"), key, how)
    )
