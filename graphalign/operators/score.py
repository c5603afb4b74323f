"""Measures of a matching."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.tables import symmetric


def weight(m: DataFrame, cand: DataFrame) -> DataFrame:
    return cand.join(m.select("eid"), "eid", "left_semi").agg(F.coalesce(F.sum("w"), F.lit(0.0)).alias("weight"))


def overlaps(m: DataFrame, pairs: DataFrame) -> DataFrame:
    ids = m.select("eid")
    both = pairs.join(ids.withColumnRenamed("eid", "e"), "e", "left_semi").join(ids.withColumnRenamed("eid", "f"), "f", "left_semi")
    return both.agg(F.count("*").alias("overlaps"))


def objective(m: DataFrame, cand: DataFrame, pairs: DataFrame, alpha: float = 1.0, beta: float = 2.0, overlap_only: bool = False) -> DataFrame:
    """weight, overlaps and alpha * weight + beta * overlaps in one row."""
    row = weight(m, cand).join(overlaps(m, pairs))
    return row.withColumn("objective", (F.lit(0.0) if overlap_only else F.lit(float(alpha)) * F.col("weight")) + F.lit(float(beta)) * F.col("overlaps"))


def by_side(m: DataFrame, cand: DataFrame, pairs: DataFrame, alpha: float, beta: float) -> DataFrame:
    """side, weight, overlaps, objective of several matchings in one job."""
    w = m.select("side", "eid").join(cand.select("eid", "w"), "eid").groupBy("side").agg(F.sum("w").alias("weight"))
    ends = m.select("side", "eid")
    o = pairs.join(ends.withColumnRenamed("eid", "e"), "e").join(ends.select(F.col("side").alias("s2"), F.col("eid").alias("f")), "f").where("side = s2").groupBy("side").agg(F.count("*").alias("overlaps"))
    return w.join(o, "side", "left").select("side", "weight", F.coalesce("overlaps", F.lit(0)).alias("overlaps")).withColumn("objective", alpha * F.col("weight") + beta * F.col("overlaps"))


def conserved(a: DataFrame, b: DataFrame, m: DataFrame) -> DataFrame:
    """Edges of A whose ends are mapped to the ends of an edge of B: src, dst, src_b, dst_b."""
    one, two = m.select(F.col("u").alias("src"), F.col("v").alias("p")), m.select(F.col("u").alias("dst"), F.col("v").alias("q"))
    moved = a.join(one, "src").join(two, "dst").select("src", "dst", F.least("p", "q").alias("src_b"), F.greatest("p", "q").alias("dst_b"))
    return moved.join(b.select(F.col("src").alias("src_b"), F.col("dst").alias("dst_b")), ["src_b", "dst_b"], "left_semi").select("src", "dst", "src_b", "dst_b")


def scores(a: DataFrame, b: DataFrame, m: DataFrame, n_a: int, n_b: int) -> DataFrame:
    """ncv, gs3, their geometric mean, edge correctness, ics and s3 in one row.

    gs3 is conserved over conserved and lost edges of the two subgraphs that the matched vertices induce.
    Where several vertices share a partner, the partner and the edges between partners count once.
    Of nothing at all (no vertices, no edges) every share is 0.
    """
    inside = lambda g, k: g.join(m.select(F.col(k).alias("src")), "src", "left_semi").join(m.select(F.col(k).alias("dst")), "dst", "left_semi").agg(F.count("*").alias(f"in_{k}"))
    row = conserved(a, b, m).agg(F.countDistinct("src_b", "dst_b").alias("c")).join(inside(a, "u")).join(inside(b, "v")).join(m.agg((F.countDistinct("u") + F.countDistinct("v")).alias("k"))).join(a.agg(F.count("*").alias("ea")))
    ratio = lambda x, y: F.when(y > 0, x / y).otherwise(F.lit(0.0))
    c, ia, ib = F.col("c"), F.col("in_u"), F.col("in_v")
    row = row.select(ratio(F.col("k"), F.lit(n_a + n_b)).alias("ncv"), ratio(c, ia + ib - c).alias("gs3"), ratio(c, F.col("ea")).alias("ec"), ratio(c, ib).alias("ics"), ratio(c, F.col("ea") + ib - c).alias("s3"))
    return row.withColumn("ncv_gs3", F.sqrt(F.col("ncv") * F.col("gs3")))


def node_accuracy(m: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of the true pairs that are in the mapping; null without any."""
    hit = truth.join(m.select("u", F.col("v").alias("got")), "u", "left")
    return hit.agg((F.sum(F.when(F.col("got") == F.col("v"), 1).otherwise(0)) / F.count("*")).alias("accuracy"))


def candidate_recall(cand: DataFrame, truth: DataFrame) -> DataFrame:
    """Share of the true pairs that are candidates; null without any."""
    found = truth.join(cand.select("u", "v").withColumn("hit", F.lit(1)), ["u", "v"], "left")
    return found.agg(F.try_divide(F.count("hit"), F.count("*")).alias("recall"))


def is_matching(m: DataFrame) -> DataFrame:
    one = lambda k: m.groupBy(k).count().where("count > 1").agg((F.count("*") == 0).alias(f"one_{k}"))
    return one("u").join(one("v")).select((F.col("one_u") & F.col("one_v")).alias("valid"))


def neighbourhood(a: DataFrame, b: DataFrame, m: DataFrame) -> DataFrame:
    """u, mnc: Jaccard of a vertex's mapped neighbours and its image's neighbours."""
    na = symmetric(a).toDF("u", "n").join(m.select(F.col("u").alias("n"), F.col("v").alias("image")), "n").select("u", "image")
    nb = symmetric(b).toDF("v", "image").join(m.select("u", "v"), "v").select("u", "image")
    c = na.withColumn("x", F.lit(1)).unionByName(nb.withColumn("x", F.lit(2))).groupBy("u", "image").agg(F.sum("x").alias("x"))
    return c.groupBy("u").agg((F.sum(F.when(F.col("x") == 3, 1).otherwise(0)) / F.count("*")).alias("mnc"))


def improvement(new: float, old: float) -> float:
    """Relative gain over a baseline."""
    return (new - old) / old if old else float("inf") if new else 0.0


def approximation(cand: DataFrame) -> DataFrame:
    """greedy, exact, ratio: weights of the half-approximate and the exact matching, the exact one by connected component."""
    from .matching import dominant, exact_matching

    one = dominant(cand.select("eid", "u", "v", "w")).agg(F.coalesce(F.sum("w"), F.lit(0.0)).alias("greedy"))
    both = one.join(exact_matching(cand).agg(F.coalesce(F.sum("w"), F.lit(0.0)).alias("exact")))
    return both.select("greedy", "exact", F.when(F.col("exact") > 0, F.col("greedy") / F.col("exact")).otherwise(1.0).alias("ratio"))


def approx_ratio(edges: list[tuple[int, int, float]]) -> float:
    """Weight of the half-approximate matching over the optimum's, on a small graph."""
    from .matching import exact, greedy

    got = greedy(range(len(edges)), [e[0] for e in edges], [e[1] for e in edges], [e[2] for e in edges])
    best = exact(edges)[0]
    return sum(edges[i][2] for i in got) / best if best else 1.0
