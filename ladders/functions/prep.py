"""Input series and points as exact integers, from the given tables."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Rows per block of running sums, and blocks per stretch of them.
BLOCK = 4096


def load(spark: SparkSession, sf_dir: str, name: str, columns: list[str] | None = None, fmt: str = "parquet") -> DataFrame:
    """A table by name, pruned to ``columns``."""
    df = spark.read.format(fmt).load(f"{sf_dir}/{name}.{fmt}")
    return df.select(*columns) if columns else df


def cents(column: str | Column) -> Column:
    """Two-decimal amounts as exact integers."""
    return F.round((F.col(column) if isinstance(column, str) else column) * 100).cast("long")


def quantised(column: str) -> Column:
    """Float vectors as thousandths, floored in double precision."""
    return F.transform(column, lambda v: F.floor(v.cast("double") * 1000).cast("long"))


def events_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(series, pos, x): event values in cents by event_id, which is the order of ts."""
    return load(spark, sf_dir, "events", ["event_id", "value"]).select(F.lit("events").alias("series"), F.col("event_id").alias("pos"), cents("value").alias("x"))


def user_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "events", ["event_id", "user_id", "value"]).select(F.col("user_id").cast("string").alias("series"), F.col("event_id").alias("pos"), cents("value").alias("x"))


def before_blocks(blocks: DataFrame, value: str) -> DataFrame:
    """(block, before): the sum of ``value`` over all earlier blocks.

    Blocks are summed by stretches of 4096 first, so the one ordered task sees a row per
    stretch; with blocks of 4096 rows that is one in sixteen million.
    """
    held = blocks.withColumn("stretch", F.floor(F.col("block") / BLOCK))
    far = held.groupBy("stretch").agg(F.sum(value).alias("t"))
    far = far.select("stretch", (F.sum("t").over(Window.orderBy("stretch")) - F.col("t")).alias("far"))
    near = F.sum(value).over(Window.partitionBy("stretch").orderBy("block")) - F.col(value)
    return held.withColumn("near", near).join(far, "stretch").select("block", (F.col("near") + F.col("far")).alias("before"))


def cumulative_series(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Running total of the events; block sums first, so no global window over rows."""
    rows = events_series(spark, sf_dir).withColumn("block", F.floor(F.col("pos") / BLOCK))
    starts = before_blocks(rows.groupBy("block").agg(F.sum("x").alias("s")), "s")
    inside = F.sum("x").over(Window.partitionBy("block").orderBy("pos"))
    return rows.withColumn("part", inside).join(starts, "block").select(F.lit("cumulative").alias("series"), "pos", (F.col("part") + F.col("before")).alias("x"))


def orders_daily(spark: SparkSession, sf_dir: str) -> DataFrame:
    days = load(spark, sf_dir, "orders", ["o_orderdate", "o_totalprice"]).groupBy(F.to_date("o_orderdate").alias("day")).agg(F.sum(cents("o_totalprice")).alias("x"))
    return days.select(F.lit("orders").alias("series"), F.unix_date("day").cast("long").alias("pos"), "x")


def orders_monthly(spark: SparkSession, sf_dir: str) -> DataFrame:
    month = (F.year("o_orderdate") * 12 + F.month("o_orderdate") - 1).cast("long")
    return load(spark, sf_dir, "orders", ["o_orderdate", "o_totalprice"]).groupBy(month.alias("pos")).agg(F.sum(cents("o_totalprice")).alias("x")).select(F.lit("orders").alias("series"), "pos", "x")


def quantity_frequencies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Frequencies by value: what a serial histogram of an attribute summarises."""
    return load(spark, sf_dir, "lineitem", ["l_quantity"]).groupBy(F.col("l_quantity").cast("long").alias("pos")).agg(F.count(F.lit(1)).alias("x")).select(F.lit("l_quantity").alias("series"), "pos", "x")


def price_frequencies(spark: SparkSession, sf_dir: str) -> DataFrame:
    """How many lines fall into each step of a thousand units of price."""
    step = F.floor(cents("l_extendedprice") / 100_000).cast("long")
    return load(spark, sf_dir, "lineitem", ["l_extendedprice"]).groupBy(step.alias("pos")).agg(F.count(F.lit(1)).alias("x")).select(F.lit("l_extendedprice").alias("series"), "pos", "x")


def size_frequencies(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part", ["p_size"]).groupBy(F.col("p_size").cast("long").alias("pos")).agg(F.count(F.lit(1)).alias("x")).select(F.lit("p_size").alias("series"), "pos", "x")


def conversation_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = load(spark, sf_dir, "conversations", ["conv_id", "turn", "text"])
    return rows.select(F.lit("conversations").alias("series"), (F.col("conv_id") * 1000 + F.col("turn")).alias("pos"), F.length(F.coalesce("text", F.lit(""))).cast("long").alias("x"))


def page_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "pages", ["page_id", "html"]).select(F.lit("pages").alias("series"), F.col("page_id").alias("pos"), F.length(F.coalesce("html", F.lit(""))).cast("long").alias("x"))


def embedding_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "embeddings", ["vec_id", "embedding"]).select(F.col("vec_id").alias("id"), quantised("embedding").alias("payload"))


def balance_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "customer", ["c_custkey", "c_acctbal"]).select(F.col("c_custkey").alias("id"), cents("c_acctbal").alias("payload"))


def name_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part", ["p_partkey", "p_name"]).groupBy(F.col("p_name").alias("payload")).agg(F.min("p_partkey").alias("id")).select("id", "payload")


def shingles(text: Column, width: int = 3) -> Column:
    """Distinct hashed word shingles of a text, as array<bigint>."""
    words = F.filter(F.split(F.lower(text), "\\s+"), lambda w: w != "")

    def grams(w: Column) -> Column:
        places = F.sequence(F.lit(1), F.greatest(F.size(w) - width + 1, F.lit(1)))
        return F.array_distinct(F.transform(places, lambda i: F.xxhash64(F.array_join(F.slice(w, i, width), " "))))

    # bound once as a lambda variable: inside a nested lambda the words would be split anew for each place
    return F.transform(F.array(words), grams)[0]


def document_texts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "documents", ["doc_id", "text"]).where("text is not null").select(F.col("doc_id").alias("id"), F.col("text").alias("payload"))


def document_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    # never null, and Spark knows it: a filter on nulls would make the shingles once more
    known = F.coalesce(shingles(F.col("payload")), F.array().cast("array<bigint>"))
    return document_texts(spark, sf_dir).select("id", known.alias("payload"))


def part_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    return load(spark, sf_dir, "part", ["p_partkey", "p_size", "p_retailprice"]).select(F.col("p_partkey").alias("id"), F.col("p_size").cast("long").alias("payload"), cents("p_retailprice").alias("cost"))
