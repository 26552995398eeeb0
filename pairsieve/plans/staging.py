"""Staged tables, global ranks and other plan pieces that several methods share."""

from __future__ import annotations

import tempfile
import time
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

_LOCAL = (1 << 33) - 1


def scratch(spark: SparkSession, label: str) -> str:
    """A fresh path in the shared folder of ``spark.checkpoint.dir``; where none is set, a local one for a local master and an error else."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        base = f"{tempfile.gettempdir()}/checkpoints"
    return f"{base.rstrip('/')}/pairsieve-{label}-{uuid.uuid4().hex}"


def stage(df: DataFrame, label: str = "stage") -> DataFrame:
    """Write and read back: cuts lineage, and what comes after reads a table that survives lost executors."""
    spark, schema, path = df.sparkSession, df.schema, scratch(df.sparkSession, label)
    df.write.parquet(path)
    del df
    release(spark)
    return spark.read.schema(schema).parquet(path)


_RELEASED = [0.0]


def release(spark: SparkSession, seconds: float = 8.0) -> None:
    """Executors keep shuffle files until the driver's garbage collector finds that their plan is gone; let it look, but not more often than every so many seconds."""
    if time.monotonic() - _RELEASED[0] >= seconds:
        spark._jvm.System.gc()
        _RELEASED[0] = time.monotonic()


def discard(*staged: DataFrame) -> None:
    """Delete staged tables that nothing will read any more."""
    for df in staged:
        for at in {f.rsplit("/", 1)[0] for f in df.inputFiles()}:
            if "/pairsieve-" not in at:
                raise ValueError(f"not a staged table: {at}")
            path = df.sparkSession._jvm.org.apache.hadoop.fs.Path(at)
            path.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(path, True)


def global_rank(df: DataFrame, order: list[Column | str], name: str = "rank") -> DataFrame:
    """``df`` with a 1-based rank in the total order ``order``, without gathering rows in one task.

    Rows are range-partitioned and sorted; a row's rank is its place in its partition plus the sizes of the partitions before,
    and only those sizes (one row per partition) are ever put in one place.
    """
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ordered = df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("_at", F.monotonically_increasing_id())
    ordered = stage(ordered, "ranked").withColumn("_part", F.shiftright("_at", 33))
    sizes = ordered.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
    before = sizes.withColumn("_before", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))).drop("_n")
    return ordered.join(F.broadcast(before), "_part").withColumn(name, F.col("_before") + F.col("_at").bitwiseAND(F.lit(_LOCAL)) + 1).drop("_at", "_part", "_before")


def views(spark: SparkSession, sf_dir: str, *names: str) -> None:
    """Temporary views over the given tables."""
    for n in names:
        spark.read.parquet(f"{sf_dir}/{n}.parquet").createOrReplaceTempView(n)


_MADE: dict[tuple, object] = {}


def files_state(spark: SparkSession, path: str) -> tuple:
    """Names, sizes and times of what lies in a folder and one level below, in whatever file system it is."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    fs = at.getFileSystem(spark._jsc.hadoopConfiguration())
    if not fs.exists(at):
        return ()
    out = []
    for f in fs.listStatus(at):
        inner = fs.listStatus(f.getPath()) if f.isDirectory() else [f]
        out += [(str(x.getPath()), x.getLen(), x.getModificationTime()) for x in inner]
    return tuple(sorted(out))


def memo(spark: SparkSession, key: tuple, build):
    """What ``build`` makes, once per application, key and state of the tables in the folder ``key[1]``: corpora and models that several
    methods start from (staged tables)."""
    key = (spark.sparkContext.applicationId, *key, files_state(spark, key[1]))
    if key not in _MADE:
        _MADE[key] = build()
    return _MADE[key]
