"""Degree bins, load balance and salting."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import WIDTHS, width_of


def bins(degrees: DataFrame, widths=WIDTHS) -> DataFrame:
    """id, degree, width, and how a group of 32 lanes is used: split among vertices, or one vertex each."""
    return degrees.select("id", "degree", width_of(F.col("degree"), widths).cast("int").alias("width"), F.when(F.col("degree") <= 16, "split").otherwise("whole").alias("lanes"))


def utilisation(degrees: DataFrame, strategy: str = "binned") -> DataFrame:
    """width, vertices, idle: share of lanes without work.  row: one group of 32 for every vertex; none: one lane each,
    all waiting for the largest degree; binned: each bin's width."""
    if strategy == "row":
        b = degrees.select("degree", F.lit(32).alias("width"))
    elif strategy == "none":
        b = degrees.select("degree", F.lit(0).alias("width"))
        return b.groupBy("width").agg(F.count("*").alias("vertices"), F.round(1 - F.sum("degree") / (F.count("*") * F.max("degree")), 6).alias("idle"))
    else:
        b = bins(degrees).select("degree", "width")
    lanes = F.ceil(F.col("degree") / F.col("width")) * F.col("width")
    return b.groupBy("width").agg(F.count("*").alias("vertices"), F.round(1 - F.sum("degree") / F.sum(lanes), 6).alias("idle"))


def salted_sum(rows: DataFrame, key: str, value: str, heavy: DataFrame, salts: int = 16) -> DataFrame:
    """Sum of value by key, in two levels for the keys in heavy, which must fit a broadcast (it is checked)."""
    from ..session import fits_broadcast

    hot = heavy.select(key).distinct().withColumn("hot", F.lit(True))
    hot = F.broadcast(hot) if fits_broadcast(hot, 100_000) else hot
    salt = F.when(F.col("hot"), F.pmod(F.xxhash64(value, F.monotonically_increasing_id()), F.lit(salts))).otherwise(F.lit(0))
    part = rows.join(hot, key, "left").withColumn("salt", salt).groupBy(key, "salt").agg(F.sum(value).alias(value))
    return part.groupBy(key).agg(F.sum(value).alias(value))


def plan(df: DataFrame, key: str, parts: int, strategy: str = "binned") -> DataFrame:
    """Rows dealt to partitions: as they are (none), by key (row), or by key and width class so that heavy keys spread (binned)."""
    if strategy == "none":
        return df
    if strategy == "row":
        return df.repartition(parts, key)
    size = df.groupBy(key).agg(F.count("*").alias("degree")).select(key, F.greatest(F.lit(1), F.floor(F.col("degree") / 512)).alias("pieces"))
    return df.join(size, key).withColumn("piece", F.pmod(F.xxhash64(F.struct(*df.columns)), F.col("pieces"))).repartition(parts, key, "piece").drop("pieces", "piece")


def split_join(left: DataFrame, right: DataFrame, key: str, most: int = 4 * WIDTHS[-1]) -> DataFrame:
    """The inner join on key.  A key with more than most rows on the left is dealt to several tasks, with its rows on the right in each."""
    size = left.groupBy(key).agg(F.count("*").alias("n")).where(F.col("n") > most).select(key, F.ceil(F.col("n") / most).cast("int").alias("pieces"))
    pieces = F.coalesce("pieces", F.lit(1))
    one = left.join(size, key, "left").withColumn("piece", F.pmod(F.xxhash64(*left.columns), pieces).cast("int")).drop("pieces")
    other = right.join(size, key, "left").withColumn("piece", F.explode(F.sequence(F.lit(0), pieces - 1))).drop("pieces")
    return one.join(other, [key, "piece"]).drop("piece")


def work(df: DataFrame, key: str, parts: int, strategy: str = "binned") -> DataFrame:
    """strategy, most, mean: rows of the fullest partition, and of all on average, as plan() deals them."""
    each = plan(df, key, parts, strategy).groupBy(F.spark_partition_id().alias("p")).agg(F.count("*").alias("n"))
    return each.agg(F.lit(strategy).alias("strategy"), F.max("n").alias("most"), (F.sum("n") / parts).alias("mean"))
