"""Readers, sinks and graphs on the given tables; every graph has columns src < dst."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.columns import factor

EDGES = "src long, dst long"


def table(spark: SparkSession, folder: str, name: str, *columns: str) -> DataFrame:
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    return df.select(*columns) if columns else df


def edge_list(spark: SparkSession, path: str, kind: str = "csv", sep: str = ",") -> DataFrame:
    """Edges from CSV, TSV or JSON lines; a coordinate file's comment lines (%) are passed over."""
    if kind == "json":
        return spark.read.schema(EDGES).json(path)
    return spark.read.schema(EDGES).csv(path, sep=sep, comment="%", mode="DROPMALFORMED")


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int = 64) -> DataFrame:
    """A table whose joins and sums on key need no shuffle."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)
    return df.sparkSession.table(name)


def write_mapping(df: DataFrame, path: str, parts: int = 16) -> None:
    df.withColumn("part", F.pmod("u", F.lit(parts))).write.mode("overwrite").partitionBy("part").parquet(path)


def write_history(spark: SparkSession, history: list[tuple], path: str) -> None:
    """The trajectory of message passing: a row for each iteration and side."""
    spark.createDataFrame(history, "iteration int, side string, weight double, overlaps long, objective double").coalesce(1).write.mode("overwrite").parquet(path)


def canonical(edges: DataFrame) -> DataFrame:
    """Undirected simple edges: src < dst, no loops, none twice, no null ids."""
    return edges.where("src is not null and dst is not null and src <> dst").select(F.least("src", "dst").cast("long").alias("src"), F.greatest("src", "dst").cast("long").alias("dst")).distinct()


def report(edges: DataFrame) -> DataFrame:
    """How many rows canonical() drops, by cause."""
    ok = "src is not null and dst is not null"
    return edges.agg(F.count("*").alias("n_rows"), F.sum(F.expr(f"case when {ok} then 0 else 1 end")).alias("nulls"), F.sum(F.expr(f"case when {ok} and src = dst then 1 else 0 end")).alias("loops"))


def symmetric(edges: DataFrame) -> DataFrame:
    """Both directions: vertex, neighbour."""
    return edges.select(F.explode(F.array(F.struct(F.col("src").alias("x"), F.col("dst").alias("n")), F.struct(F.col("dst").alias("x"), F.col("src").alias("n")))).alias("e")).select("e.x", "e.n")


def degrees(edges: DataFrame) -> DataFrame:
    return symmetric(edges).groupBy("x").agg(F.count("*").alias("degree")).withColumnRenamed("x", "id")


def permuted(edges: DataFrame, n: int) -> DataFrame:
    """The same graph with its vertices renamed by the affine permutation."""
    move = lambda c: F.pmod(F.col(c) * factor(n) + 7, F.lit(n)).cast("long")
    return canonical(edges.select(move("src").alias("src"), move("dst").alias("dst")))


def thinned(edges: DataFrame, percent: int) -> DataFrame:
    """Drops edges by a rule on their ends: about so many percent."""
    return edges.where((31 * F.col("src") + 17 * F.col("dst")) % 100 >= percent)


def vectors(spark: SparkSession, folder: str) -> DataFrame:
    return table(spark, folder, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("vec"))


def emb_knn(spark: SparkSession, folder: str, m: int = 4) -> DataFrame:
    from ..operators.sparsify import nearest

    v = vectors(spark, folder)
    return canonical(nearest(v, v, m, side="left", other_than_self=True).select(F.col("u").alias("src"), F.col("v").alias("dst")))


def _co_occurring(items: DataFrame, group: str, item: str, least: int, frequent: bool = False) -> DataFrame:
    """Pairs of items in at least so many common groups; counts are summed before the shuffle.

    frequent: groups may be very large.  Two items with least groups in common share one that is
    not among the least - 1 largest of either, so only pairs that meet there are counted.
    """
    one = items.select(group, item).distinct()
    if frequent and least > 1:
        size = one.groupBy(group).agg(F.count("*").alias("size"))
        rank = F.row_number().over(W.partitionBy(item).orderBy(F.desc("size"), group))
        rare = one.join(size, group).withColumn("r", rank).where(f"r >= {least}").select(group, item)
        met = rare.alias("a").join(rare.alias("b"), group).where(f"a.{item} < b.{item}").select(F.col(f"a.{item}").alias("src"), F.col(f"b.{item}").alias("dst")).distinct()
        held = one.groupBy(item).agg(F.collect_set(group).alias("g"))
        both = met.join(held.toDF("src", "ga"), "src").join(held.toDF("dst", "gb"), "dst").where(F.size(F.array_intersect("ga", "gb")) >= least)
        return both.select(F.col("src").cast("long").alias("src"), F.col("dst").cast("long").alias("dst"))
    return one.alias("a").join(one.alias("b"), group).where(f"a.{item} < b.{item}").groupBy(F.col(f"a.{item}").cast("long").alias("src"), F.col(f"b.{item}").cast("long").alias("dst")).agg(F.count("*").alias("c")).where(F.col("c") >= least).select("src", "dst")


def part_copurchase(spark: SparkSession, folder: str, least: int = 2) -> DataFrame:
    return _co_occurring(table(spark, folder, "lineitem", "l_orderkey", "l_partkey"), "l_orderkey", "l_partkey", least)


def supp_cosupply(spark: SparkSession, folder: str, least: int = 28) -> DataFrame:
    return _co_occurring(table(spark, folder, "lineitem", "l_orderkey", "l_suppkey"), "l_orderkey", "l_suppkey", least)


def doc_shared_line(spark: SparkSession, folder: str, shortest: int = 20, pairs: int = 20) -> DataFrame:
    """Documents that share a line: all pairs of up to so many documents; more are joined to the first of them, a star."""
    lines = table(spark, folder, "documents", "doc_id", "text").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= shortest).select("doc_id", F.md5("line").alias("line")).distinct()
    shared = lines.groupBy("line").agg(F.count("*").alias("n"), F.min("doc_id").alias("first")).where("n > 1")
    few = _co_occurring(lines.join(shared.where(f"n <= {pairs}"), "line", "left_semi"), "line", "doc_id", 1)
    many = lines.join(shared.where(f"n > {pairs}"), "line").where("first < doc_id").select(F.col("first").cast("long").alias("src"), F.col("doc_id").cast("long").alias("dst"))
    return few.union(many).distinct()


def page_shared_link(spark: SparkSession, folder: str, least: int = 3) -> DataFrame:
    links = table(spark, folder, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    return _co_occurring(links, "href", "page_id", least, frequent=True)


def user_succession(spark: SparkSession, folder: str, gap: int = 20) -> DataFrame:
    return canonical(successions(table(spark, folder, "events", "event_id", "ts", "user_id"), gap))


def successions(events: DataFrame, gap: int) -> DataFrame:
    """Users of consecutive events at most gap seconds apart.

    Events are ordered within hours; an hour's last event meets the next hour's first, so there
    is no single ordering of all rows.
    """
    e = events.select("event_id", "user_id", F.col("ts").cast("timestamp").cast("long").alias("at"), F.unix_micros(F.col("ts").cast("timestamp")).alias("us")).withColumn("hour", F.floor(F.col("at") / 3600))
    w = W.partitionBy("hour").orderBy("us", "event_id")
    inner = e.select("us", "user_id", F.lag("us").over(w).alias("us0"), F.lag("user_id").over(w).alias("u0"))
    last = e.groupBy((F.col("hour") + 1).alias("hour")).agg(F.max(F.struct("us", "event_id", "user_id")).alias("l"))
    first = e.groupBy("hour").agg(F.min(F.struct("us", "event_id", "user_id")).alias("f"))
    border = last.join(first, "hour").select(F.col("f.us").alias("us"), F.col("f.user_id").alias("user_id"), F.col("l.us").alias("us0"), F.col("l.user_id").alias("u0"))
    return inner.unionByName(border).where(F.col("us") - F.col("us0") <= gap * 1_000_000).where("u0 <> user_id").select(F.col("u0").alias("src"), F.col("user_id").alias("dst"))


def nation_trade(spark: SparkSession, folder: str) -> DataFrame:
    """Pairs of nations with more shipments between them than the median pair."""
    sold = table(spark, folder, "lineitem", "l_orderkey", "l_suppkey").join(table(spark, folder, "orders", "o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    sold = sold.join(table(spark, folder, "customer", "c_custkey", "c_nationkey"), F.col("o_custkey") == F.col("c_custkey")).join(table(spark, folder, "supplier", "s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    pairs = sold.where("c_nationkey <> s_nationkey").groupBy(F.least("c_nationkey", "s_nationkey").cast("long").alias("src"), F.greatest("c_nationkey", "s_nationkey").cast("long").alias("dst")).agg(F.count("*").alias("c"))
    return pairs.join(pairs.agg(F.percentile("c", F.lit(0.5)).alias("mid"))).where("c > mid").select("src", "dst")


def attachment(spark: SparkSession, n: int, m: int = 3, seed: int = 1) -> DataFrame:
    """grown() over n vertices."""
    return grown(spark.range(n), m, seed)


def part_attachment(spark: SparkSession, folder: str, m: int = 3) -> DataFrame:
    """grown() over all parts, which join in the order of their keys."""
    return grown(numbered(table(spark, folder, "part", "p_partkey"), "p_partkey").select("id"), m)


def numbered(rows: DataFrame, key: str, width: int = 4_096) -> DataFrame:
    """key, id: the distinct keys numbered from 0 in ascending order.  Keys are ordered within runs of width, and runs by their sums."""
    one = rows.where(F.col(key).isNotNull()).select(F.col(key).cast("long").alias(key)).distinct().withColumn("run", F.floor(F.col(key) / width))
    before = F.sum("n").over(W.orderBy("run").rowsBetween(W.unboundedPreceding, -1))
    runs = one.groupBy("run").agg(F.count("*").alias("n")).select("run", F.coalesce(before, F.lit(0)).alias("before"))
    place = F.row_number().over(W.partitionBy("run").orderBy(key)) - 1
    return one.withColumn("place", place).join(runs, "run").select(key, (F.col("before") + F.col("place")).alias("id"))


def grown(vertices: DataFrame, m: int = 3, seed: int = 1) -> DataFrame:
    """A growing graph on ids 0 to n - 1: each new vertex picks m ends of earlier picks by hash draws, so early vertices become hubs.

    A draw follows the chain of picks back (copying model), so every vertex is made on its own.
    """
    rows = vertices.where("id > 0").select(F.col("id").alias("src"), F.explode(F.sequence(F.lit(0), F.lit(m - 1))).alias("j"))
    rows = rows.withColumn("dst", F.col("src"))
    for hop in range(4):
        rows = rows.withColumn("draw", F.xxhash64(F.lit(seed), "dst", "j", F.lit(hop)))
        go = F.lit(True) if hop == 0 else (F.pmod(F.shiftright("draw", 32), F.lit(2)) == 0) & (F.col("dst") > 0)
        rows = rows.withColumn("dst", F.when(go, F.pmod("draw", F.greatest("dst", F.lit(1)))).otherwise(F.col("dst")))
    return canonical(rows.select("src", "dst"))
