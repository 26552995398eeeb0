"""The row-local rules, dedup, windows, joins and funnel on streams; each runs over what is there and stops.

Streams read staged files with explicit schemas. A result is collected in a sink folder and read back, so it can be compared with its
batch twin. Novelty in arrival order keeps state per bigram and differs by nature from the score order.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from pairsieve.functions.text import ngrams, tokenize
from pairsieve.methods import prefilter as P
from pairsieve.plans.staging import scratch
from pairsieve.sources import corpora as C


def as_stream(df: DataFrame, files: int = 4) -> DataFrame:
    """``df`` written to a folder and read as a stream, one file per micro-batch."""
    path = scratch(df.sparkSession, "stream-in")
    df.repartition(files).write.parquet(path)
    return df.sparkSession.readStream.schema(df.schema).option("maxFilesPerTrigger", 1).parquet(path)


def drain(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Run a stream over what is there; append mode into a file sink, other modes by batches of which the last counts."""
    spark = stream.sparkSession
    out, state = scratch(spark, "stream-out"), scratch(spark, "stream-state")
    if mode == "append":
        stream.writeStream.format("parquet").option("path", out).option("checkpointLocation", state).outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(stream.schema).parquet(out)

    def write(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{out}/last" if mode == "complete" else f"{out}/batch={number}")

    stream.writeStream.foreachBatch(write).option("checkpointLocation", state).outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(stream.schema).parquet(f"{out}/last" if mode == "complete" else f"{out}/batch=*")


def events(spark: SparkSession, sf_dir: str) -> DataFrame:
    return C.read(spark, sf_dir, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def stream_filter(s, d):
    """Rules that look at one pair: identical, numbers, length."""
    p = P.keys(as_stream(C.lag_pairs(s, d))).filter("msrc <> mtgt and ssrc <> stgt")
    return drain(p.filter(P.numbers_ok()).filter(P.length_ok()).select("pair_id"))


def stream_dedup(s, d):
    """Keys seen within the watermark pass once; which row of a key passes depends on arrival, so keys come back.

    A line's place in its document stands for the second it arrived at (below a million, so none is late); state older than thirty days leaves.
    """
    at = F.timestamp_seconds(F.lit(100 * 86_400) + F.col("pair_id") % 1_000_000).alias("at")  # the watermark starts at 1970
    p = P.keys(as_stream(C.lag_pairs(s, d))).select("key1", at)
    return drain(p.withWatermark("at", "30 days").dropDuplicatesWithinWatermark(["key1"]).select("key1"))


def _windowed(s, d, *w):
    e = as_stream(events(s, d))
    g = e.withWatermark("ts", "10 minutes").groupBy(F.window("ts", *w), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return drain(g.select(F.col("window.start").cast("timestamp_ntz").alias("start"), "event_type", "n"), "complete")


def stream_tumbling(s, d):
    return _windowed(s, d, "1 hour")


def stream_sliding(s, d):
    return _windowed(s, d, "1 hour", "30 minutes")


def stream_session(s, d):
    e = as_stream(events(s, d))
    g = e.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return drain(g.select(F.col("session_window.start").cast("timestamp_ntz").alias("start"), "user_id", "n"), "complete")


def stream_static_join(s, d):
    names = C.read(s, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    return drain(as_stream(events(s, d)).join(names, "user_id").select("event_id", "c_mktsegment"))


def stream_interval_join(s, d):
    a = as_stream(events(s, d).filter("event_type = 'click'")).select("user_id", F.col("event_id").alias("click_id"), F.col("ts").alias("clicked")).withWatermark("clicked", "3650 days")
    b = as_stream(events(s, d).filter("event_type = 'purchase'")).select(F.col("user_id").alias("buyer"), F.col("event_id").alias("purchase_id"), F.col("ts").alias("bought")).withWatermark("bought", "3650 days")
    return drain(a.join(b, F.expr("user_id = buyer and bought >= clicked and bought <= clicked + interval 1 hour")).select("click_id", "purchase_id"))


def stream_funnel(s, d):
    p = P.keys(as_stream(C.lag_pairs(s, d)))
    reason = F.when(F.col("msrc") == F.col("mtgt"), "identical").when(~P.numbers_ok(), "numbers").when(F.col("ssrc") == F.col("stgt"), "identical_stripped").when(~P.length_ok(), "length").otherwise("kept")
    return drain(p.groupBy(reason.alias("reason")).agg(F.count(F.lit(1)).alias("pairs")), "complete")


def stream_novelty_arrival(s, d):
    """pair_id of pairs that bring a new source bigram, in order of arrival: by micro-batch, and by pair_id within one; state: a table of the bigrams seen."""
    state, seen = scratch(s, "stream-state"), scratch(s, "stream-grams")

    def first(batch: DataFrame, number: int) -> None:
        spread = batch.repartition(int(batch.sparkSession.conf.get("spark.sql.shuffle.partitions")))  # a batch is one file
        grams = spread.select("pair_id", F.explode(F.array_distinct(ngrams(tokenize("src"), 2))).alias("gram"))
        new = grams.groupBy("gram").agg(F.min("pair_id").alias("pair_id"))
        if number:  # only what earlier batches left, so a batch that runs again finds the same
            new = new.join(batch.sparkSession.read.parquet(*[f"{seen}/batch={k}" for k in range(number)]).select("gram"), "gram", "left_anti")
        new.write.mode("overwrite").parquet(f"{seen}/batch={number}")

    as_stream(C.lag_pairs(s, d).select("pair_id", "src"), 2).writeStream.foreachBatch(first).option("checkpointLocation", state).trigger(availableNow=True).start().awaitTermination()
    return s.read.schema("gram string, pair_id long").parquet(f"{seen}/batch=*").select("pair_id").distinct()


QUERIES = {f.__name__: f for f in (stream_filter, stream_dedup, stream_tumbling, stream_sliding, stream_session, stream_static_join, stream_interval_join, stream_funnel, stream_novelty_arrival)}
