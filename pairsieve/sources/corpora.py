"""Sentence lines and pair corpora on the given tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from pairsieve.functions.text import draw, tokenize
from pairsieve.plans.staging import global_rank, memo, stage

PAIR = "pair_id long, src string, tgt string"


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, pos (from 0), lang, source, line, tok, and line_id = doc_id * 1,000,000 + pos."""
    docs = read(spark, sf_dir, "documents").filter("text is not null")
    rows = docs.select("doc_id", "lang", "source", F.posexplode(F.split("text", "\n")).alias("pos", "line"))
    return rows.withColumn("tok", tokenize("line")).withColumn("line_id", F.col("doc_id") * 1_000_000 + F.col("pos"))


def cut_once(rows: DataFrame) -> DataFrame:
    """Rows of ``lines`` whose tokens are cut once a row, behind a generator; else a filter and each use after it cut them anew."""
    return rows.drop("tok").select("*", F.explode(F.array(tokenize("line"))).alias("tok"))


def lag_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C3: a line and its successor in the document."""
    after = F.lead("line").over(Window.partitionBy("doc_id").orderBy("pos"))
    return lines(spark, sf_dir).select(F.col("line_id").alias("pair_id"), F.col("line").alias("src"), after.alias("tgt")).filter("tgt is not null")


def turn_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C4: a user turn and the assistant turn after it."""
    turns = read(spark, sf_dir, "conversations")
    user, answer = turns.filter("role = 'user'"), turns.filter("role = 'assistant'")
    answer = answer.select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("text").alias("tgt"))
    return user.join(answer, ["conv_id", "turn"]).select((F.col("conv_id") * 1000 + F.col("turn")).alias("pair_id"), F.col("text").alias("src"), "tgt")


def lexicon(spark: SparkSession, sf_dir: str) -> DataFrame:
    """src_tok, tgt_tok, rank: the German type of frequency rank r stands for the English one of rank r."""
    return memo(spark, ("lexicon", sf_dir), lambda: stage(_lexicon(spark, sf_dir), "lexicon"))


def _lexicon(spark: SparkSession, sf_dir: str) -> DataFrame:
    types = lines(spark, sf_dir).filter(F.col("lang").isin("de", "en")).select("lang", F.explode("tok").alias("t")).groupBy("lang", "t").agg(F.count(F.lit(1)).alias("n"))
    types = stage(types, "types")
    de, en = (global_rank(types.filter(F.col("lang") == x), [F.desc("n"), F.col("t")]).select("t", "rank") for x in ("de", "en"))
    size = en.agg(F.max("rank").alias("v"))
    wrapped = de.crossJoin(F.broadcast(size)).withColumn("at", (F.col("rank") - 1) % F.col("v") + 1)  # one row on the right
    return wrapped.select(F.col("t").alias("src_tok"), "rank", "at").join(en.select(F.col("rank").alias("at"), F.col("t").alias("tgt_tok")), "at").select("src_tok", "tgt_tok", "rank")


def _images(rows: DataFrame, words: DataFrame) -> DataFrame:
    """``rows`` (line_id, tok) with ``image``: every token replaced by its lexicon partner, in order."""
    each = rows.select("line_id", F.posexplode("tok").alias("i", "src_tok")).join(words.select("src_tok", "tgt_tok"), "src_tok")
    image = each.groupBy("line_id").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "tgt_tok"))), lambda x: x["tgt_tok"]).alias("image"))
    return rows.join(image, "line_id")


def cipher_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C1: distinct German lines of 5 to 150 tokens and their images; split by the md5 of the source."""
    return memo(spark, ("cipher_pairs", sf_dir), lambda: stage(_cipher_pairs(spark, sf_dir), "cipher-pairs"))


def _cipher_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    de = cut_once(lines(spark, sf_dir).filter("lang = 'de'")).filter("size(tok) between 5 and 150").withColumn("src", F.array_join("tok", " "))
    first = de.groupBy("src").agg(F.min("line_id").alias("line_id")).withColumn("tok", F.split("src", " "))
    fold = draw(F.col("src"), 10)
    split = F.when(fold < 8, "train").when(fold == 8, "dev").otherwise("test")
    return _images(first, lexicon(spark, sf_dir)).select(F.col("line_id").alias("pair_id"), "src", F.array_join("image", " ").alias("tgt"), split.alias("split"))


#: Upper ends (in percent of pairs) of what becomes of a crawl pair.
KINDS = (("none", 31), ("misaligned", 51), ("wrong_language", 61), ("copy", 69), ("digits", 77), ("deletion", 87), ("offset", 95), ("over_long", 100))


def crawl_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C2: all German lines of 5 to 150 tokens, 31 in 100 with their image, the others with an error of a known kind."""
    return memo(spark, ("crawl_pairs", sf_dir), lambda: stage(_crawl_pairs(spark, sf_dir), "crawl-pairs"))


def _crawl_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    every = lines(spark, sf_dir)
    de = _images(cut_once(every.filter("lang = 'de'")).filter("size(tok) between 5 and 150").select("line_id", "tok"), lexicon(spark, sf_dir))
    de = stage(global_rank(de, [F.col("line_id")], "rn"), "german")
    foreign = global_rank(cut_once(every.filter("lang in ('fr', 'es')")).filter("size(tok) between 5 and 150").select("line_id", "tok"), [F.col("line_id")], "fn").select(F.col("fn"), F.col("tok").alias("foreign"))
    foreign = stage(foreign, "foreign")
    n, m = de.count(), foreign.count()
    other = de.select(F.col("rn").alias("pn"), F.col("image").alias("partner"))
    rows = de.withColumn("pn", (F.col("rn") + 96) % n + 1).join(other, "pn").withColumn("fn", F.col("rn") % max(m, 1) + 1).join(foreign, "fn", "left")
    d = draw(F.col("line_id"), 100)
    kind = F.when(d < KINDS[0][1], KINDS[0][0])
    for name, top in KINDS[1:]:
        kind = kind.when(d < top, name)
    size = F.size("image")
    kept = F.filter("image", lambda x, i: draw(F.concat_ws(":", F.col("line_id").cast("string"), i.cast("string")), 100) >= 50)
    turned = F.concat(F.slice("image", F.floor(size / 2).cast("int") + 1, size), F.slice("image", 1, F.floor(size / 2).cast("int")))
    tgt = (
        F.when(F.col("kind") == "misaligned", F.col("partner")).when(F.col("kind") == "wrong_language", F.col("foreign")).when(F.col("kind") == "copy", F.col("tok"))
        .when(F.col("kind") == "digits", F.concat("image", F.array(F.lit("99"), F.lit("8"), F.lit("3")))).when(F.col("kind") == "deletion", kept)
        .when(F.col("kind") == "offset", turned).when(F.col("kind") == "over_long", F.flatten(F.array_repeat(F.col("image"), F.ceil(F.lit(160) / size).cast("int")))).otherwise(F.col("image"))
    )
    src = F.when(F.col("kind") == "digits", F.concat("tok", F.array(F.lit("12"), F.lit("7"), F.lit("3")))).otherwise(F.col("tok"))
    severity = F.when(F.col("kind") == "none", 0.0).when(F.col("kind") == "deletion", F.round(1 - F.size(kept) / size, 6)).otherwise(1.0)
    out = rows.withColumn("kind", kind)
    return out.select(F.col("line_id").alias("pair_id"), F.array_join(src, " ").alias("src"), F.array_join(F.coalesce(tgt, F.col("tok")), " ").alias("tgt"), (F.col("kind") == "none").alias("is_parallel"), F.col("kind").alias("error_type"), severity.alias("severity"))


def passage_pairs(spark: SparkSession, sf_dir: str, least: int = 3) -> DataFrame:
    """C5: benchmark items and document lines that share at least ``least`` distinct words of five letters or more; the truth is containment."""
    items = read(spark, sf_dir, "benchmark").withColumn("itok", tokenize("text"))
    words = lambda df, key, tok: df.select(*key, F.explode(F.array_distinct(F.filter(tok, lambda x: F.length(x) >= 5))).alias("w"))
    rows = lines(spark, sf_dir)
    met = words(rows, ["line_id"], "tok").join(F.broadcast(words(items, ["item_id"], "itok")), "w").groupBy("item_id", "line_id").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") >= least)
    both = met.join(rows.select("line_id", "line", "tok"), "line_id").join(F.broadcast(items.select("item_id", "text", "itok")), "item_id")
    return both.select("item_id", "line_id", F.col("text").alias("src"), F.col("line").alias("tgt"), (F.instr("line", F.col("text")) > 0).alias("is_parallel"))


def passage_windows(spark: SparkSession, sf_dir: str, least: int = 3) -> DataFrame:
    """C5 over whole texts: as ``passage_pairs``, but an item of m lines meets every m successive lines of a document (all of a shorter one).

    line_id is that of the first line. A text that holds an item holds it in such lines, so no containment runs over their edge.
    The first and last word of an item may be cut, so few words need two less (one at least); an item without such words meets nothing.
    """
    long_words = lambda tok: F.array_distinct(F.filter(tok, lambda x: F.length(x) >= 5))
    items = read(spark, sf_dir, "benchmark").withColumn("words", long_words(tokenize("text"))).withColumn("width", F.size(F.split("text", "\n")))
    each = items.select("item_id", "width", F.greatest(F.least(F.lit(least), F.size("words") - 2), F.lit(1)).alias("need"), F.explode("words").alias("w"))
    docs = read(spark, sf_dir, "documents").filter("text is not null").select("doc_id", "text", F.split("text", "\n").alias("all"))
    rows = docs.select("doc_id", F.size("all").alias("height"), F.posexplode("all").alias("pos", "line"))
    hits = rows.select("doc_id", "height", "pos", F.explode(long_words(tokenize("line"))).alias("w")).join(F.broadcast(each), "w")
    last = F.least(F.col("pos"), F.greatest(F.col("height") - F.col("width"), F.lit(0)))
    hits = hits.select("item_id", "doc_id", "w", "width", "need", F.explode(F.sequence(F.greatest(F.col("pos") - F.col("width") + 1, F.lit(0)), last)).alias("first")).distinct()
    met = hits.groupBy("item_id", "doc_id", "first", "width", "need").agg(F.count(F.lit(1)).alias("n")).filter("n >= need")
    both = met.join(docs, "doc_id").join(F.broadcast(items.select("item_id", F.col("text").alias("src"))), "item_id")
    both = both.withColumn("tgt", F.array_join(F.slice("all", F.col("first") + 1, F.col("width")), "\n"))
    return both.select("item_id", (F.col("doc_id") * 1_000_000 + F.col("first")).alias("line_id"), "src", "tgt", (F.instr("tgt", F.col("src")) > 0).alias("is_parallel"))


def vector_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    """C6: vectors 2k and 2k + 1; positive where they share a label."""
    v = read(spark, sf_dir, "embeddings")
    even, odd = v.filter("vec_id % 2 = 0"), v.filter("vec_id % 2 = 1")
    odd = odd.select((F.col("vec_id") - 1).alias("pair_id"), F.col("embedding").alias("v"), F.col("label").alias("l2"))
    return even.select(F.col("vec_id").alias("pair_id"), F.col("embedding").alias("u"), "label").join(odd, "pair_id").select("pair_id", "u", "v", (F.col("label") == F.col("l2")).alias("is_parallel"))
