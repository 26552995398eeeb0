"""Exact deduplication as a stateful stream: keyed state on disk, no expiry, full bytes checked on hits.

State per digest, in the RocksDB state store: the number of rows and the largest (doc_id, content locator), the locator being
the file and row that hold the content. Rows come as a stream of (digest, doc_id, locator); every micro-batch appends the
entries it changed, and the entry with the most rows is a digest's state. A hit (a row whose digest holds other rows too) is
confirmed by comparing its bytes with the bytes at the locator; a digest with any failed comparison is split by text, so that
no digest decides alone. Everything is DataFrame and SQL functions.

Null text counts as empty. Of rows with one text and one doc_id the last by locator is the one kept. An empty table gives an
empty result. Other columns play no part.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.llm.common import free_name, join_skewed, scratch, settings, stage, table

ROCKS = "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
#: Hits that meet one copy of the stored content; more copies of it go out for larger groups.
PER_COPY = 64


def located(docs: DataFrame) -> DataFrame:
    """doc_id, text, text_sha256 and locator ``at`` of every row; rows that no file holds as they are get staged first."""
    if "_metadata" in docs.columns or not _has_files(docs):
        docs = stage(docs.select("doc_id", "text"), "located")
    at = F.struct(F.col("_metadata.file_path").alias("file"), F.col("_metadata.row_index").alias("row"))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).alias("text"), at.alias("at"))
    return texts.withColumn("text_sha256", F.sha2("text", 256))


def _has_files(docs: DataFrame) -> bool:
    try:
        return bool(docs.select("_metadata.row_index").columns)
    except Exception:  # noqa: BLE001  the analyzer's answer is a plain "no such column"
        return False


def feed(keys: DataFrame, state_dir: str, out: str) -> None:
    """Run a stream of (digest, doc_id, at) through the state in ``state_dir``; changed entries go to ``out``.

    Called again with later rows and the same folders it goes on from the state it left.
    """
    state = keys.groupBy("digest").agg(F.count(F.lit(1)).alias("n_rows"), F.max(F.struct("doc_id", "at")).alias("keep"))

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/batch={number}")

    with settings(keys.sparkSession, spark__sql__streaming__stateStore__providerClass=ROCKS, spark__sql__streaming__stateStore__rocksdb__changelogCheckpointing__enabled="true", spark__sql__streaming__stateStore__rocksdb__allowFAllocate="false"):
        state.writeStream.outputMode("update").option("checkpointLocation", state_dir).foreachBatch(write).trigger(availableNow=True).start().awaitTermination()


def _state(entries: DataFrame) -> DataFrame:
    """The last entry written for each digest."""
    return entries.groupBy("digest").agg(F.max("n_rows").alias("n_rows"), F.max("keep").alias("keep"))


def decide(docs: DataFrame, digest: Column | None = None) -> DataFrame:
    """doc_id, keep_id, group_size, kept, text_sha256 and locator ``at`` for every row of ``docs``.

    ``digest`` (default: the SHA-256 of the text) may be any function of ``text``; results never depend on it.
    """
    spark = docs.sparkSession
    rows = located(docs)
    work = scratch(spark, "exact")
    keyed = rows.withColumn("digest", F.col("text_sha256") if digest is None else digest)
    keyed.drop("text").write.parquet(f"{work}/keys")
    keys = spark.read.parquet(f"{work}/keys")
    total = keys.count()
    feed(spark.readStream.schema(keys.schema).parquet(f"{work}/keys").select("digest", "doc_id", "at"), f"{work}/state", f"{work}/entries")
    state = _state(spark.read.schema("digest string, n_rows long, keep struct<doc_id: long, at: struct<file: string, row: long>>").parquet(f"{work}/entries")) if total else None
    if state is None:
        return keys.select("doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"), F.lit(True).alias("kept"), "text_sha256", "at")
    groups = stage(state.filter("n_rows > 1"), "groups")
    hits = stage(join_skewed(keys.select("digest", "at"), groups, ["digest"], total), "hits")
    split = stage(_failed(rows, hits), "collided")
    plain = keys.join(hits.select("at", "n_rows", "keep"), "at", "left").select(
        "doc_id",
        F.coalesce("keep.doc_id", "doc_id").alias("keep_id"),
        F.coalesce("n_rows", F.lit(1)).alias("group_size"),
        F.coalesce(F.col("keep.at") == F.col("at"), F.lit(True)).alias("kept"),
        "text_sha256", "at", "digest",
    )
    if split.isEmpty():
        return plain.drop("digest")
    return plain.join(split, "digest", "left_anti").drop("digest").unionByName(_by_text(rows, keys.join(split, "digest", "left_semi")))


def _failed(rows: DataFrame, hits: DataFrame) -> DataFrame:
    """Digests under which some row's bytes differ from those at the locator."""
    copies = F.ceil(F.col("n_rows") / PER_COPY).cast("int")
    held = stage(rows.select("at", "text").join(hits.hint("merge"), "at").withColumn("copies", copies), "held")  # texts move once
    one = held.withColumn("copy", F.pmod(F.xxhash64("at"), F.col("copies")).cast("int")).select("digest", "copy", "text")
    stored = held.filter(F.col("at") == F.col("keep.at")).select("digest", F.explode(F.sequence(F.lit(0), F.col("copies") - 1)).alias("copy"), F.col("text").alias("stored"))
    return one.join(stored.hint("merge"), ["digest", "copy"]).filter(F.col("text") != F.col("stored")).select("digest").distinct()


def _by_text(rows: DataFrame, keys: DataFrame) -> DataFrame:
    """The same decisions from the texts alone, for rows whose digests proved ambiguous."""
    own = stage(rows.join(keys.select("at"), "at", "left_semi"), "ambiguous")
    groups = own.groupBy("text").agg(F.count(F.lit(1)).alias("group_size"), F.max(F.struct("doc_id", "at")).alias("keep"))
    joined = join_skewed(own, groups, ["text"], own.count())
    return joined.select("doc_id", F.col("keep.doc_id").alias("keep_id"), "group_size", (F.col("keep.at") == F.col("at")).alias("kept"), "text_sha256", "at")


def keep_one(docs: DataFrame) -> DataFrame:
    """``docs`` with all its columns, one row of each group of equal texts."""
    names = docs.columns
    if any(c.lower() == "_metadata" for c in names):  # would hide where rows lie
        docs = docs.toDF(*[c if c in ("doc_id", "text") else f"c{i}" for i, c in enumerate(names)])
        docs = stage(docs, "rows")
    elif not _has_files(docs):
        docs = stage(docs, "rows")
    file, row = free_name(docs, "file"), free_name(docs, "row")
    gone = decide(docs).filter(~F.col("kept")).select(F.col("at.file").alias(file), F.col("at.row").alias(row))
    named = docs.select("*", F.col("_metadata.file_path").alias(file), F.col("_metadata.row_index").alias(row))
    return named.join(stage(gone, "dropped").hint("merge"), [file, row], "left_anti").drop(file, row).toDF(*names)


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decide(table(spark, sf_dir, "documents")).drop("at")


QUERIES = {"op8_exact_dedup": op8_exact_dedup}
SQL = {
    "op8_exact_dedup": """
        SELECT doc_id, max(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = max(doc_id) OVER w AS kept, sha256(coalesce(text, '')) AS text_sha256
        FROM documents WINDOW w AS (PARTITION BY coalesce(text, ''))
    """
}
