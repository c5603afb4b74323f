"""Queries by name; oracles.py has DuckDB SQL for those that it can express."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.columns import bounded, cosine, factor
from ..operators import baselines, bp, embed, matching, overlap, score, skew, sparsify
from ..session import checkpointed
from ..sources import tables as S
from ..streaming import windows
from . import alignment, costs

ALPHA, BETA, GAMMA = 1.0, 2.0, 0.5  # of the runs on dyadic weights, which are exact


@dataclass
class Instance:
    """G1 and its permuted copy, which share their vectors: candidates and squares on dyadic weights."""

    n: int
    a: DataFrame
    b: DataFrame
    truth: DataFrame
    ya: DataFrame
    yb: DataFrame
    cand: DataFrame


def truth_of(v: DataFrame, n: int) -> DataFrame:
    return v.select(F.col("id").alias("u"), F.pmod(F.col("id") * factor(n) + 7, F.lit(n)).alias("v"))


def instance(spark: SparkSession, d: str, k: int = 10, percent: int = 0) -> Instance:
    y = S.vectors(spark, d)
    n = y.count()
    a = checkpointed(S.emb_knn(spark, d))
    b = S.permuted(S.thinned(a, percent), n)
    truth = truth_of(y, n)
    yb = y.select(F.pmod(F.col("id") * factor(n) + 7, F.lit(n)).alias("id"), "vec")
    cand = checkpointed(sparsify.finalise(sparsify.nearest(y, yb, k), n))
    return Instance(n, a, checkpointed(b), truth, y, yb, cand)


def _pairs(i: Instance) -> DataFrame:
    return overlap.squares(i.a, i.b, i.cand, "via_a")


def _iter(i: Instance, p: int) -> tuple[DataFrame, DataFrame]:
    edges, squares = bp.iterated(i.cand, checkpointed(_pairs(i)), ALPHA, BETA, GAMMA, 1)
    for q in range(2, p + 1):
        edges, squares = checkpointed(edges), checkpointed(squares)
        edges, squares = bp.step(edges.select("eid", "u", "v", "w", "y", "z"), squares, ALPHA, BETA, GAMMA**q, False)
    return edges, squares


def knn_candidates(s, d):
    return instance(s, d).cand


def density_candidates(s, d):
    i = instance(s, d)
    return sparsify.finalise(sparsify.by_density(i.ya, i.yb, 0.01), i.n).select("u", "v", "w")


def complete_candidates(s, d):
    i = instance(s, d)
    return sparsify.complete(i.ya, i.yb, most=None).groupBy("u").agg(F.count("*").alias("n"))


def _prior(s, d):
    t = truth_of(S.vectors(s, d), S.vectors(s, d).count())
    return t.where("u % 5 = 0")


def prior_candidates(s, d):
    return sparsify.from_prior(_prior(s, d), 0.5).withColumnRenamed("sim", "w")


def merge_candidates(s, d):
    i = instance(s, d)
    return sparsify.merged(i.cand.select("u", "v", F.col("w").alias("sim")), sparsify.from_prior(_prior(s, d))).withColumnRenamed("sim", "w")


def overlap_pairs(s, d):
    return _pairs(instance(s, d))


def overlap_row_degree(s, d):
    return overlap.row_degrees(_pairs(instance(s, d)))


def bp_iter1(s, d):
    return _iter(instance(s, d), 1)[0].select("eid", "d", F.col("yc").alias("y"), F.col("zc").alias("z"))


def bp_iter3(s, d):
    return _iter(instance(s, d), 3)[0].select("eid", "d", F.col("yc").alias("y"), F.col("zc").alias("z"))


def bp_bound(s, d):
    q = _iter(instance(s, d), 1)[1]
    return q.select("e", "f", bounded(BETA, F.col("s_fe")).alias("f_ef"), bounded(BETA, F.col("s_ef")).alias("f_fe"))


def bp_strength(s, d):
    i = instance(s, d)
    edges, squares = bp.start(i.cand, checkpointed(_pairs(i)))
    return bp.strengths(edges, squares, ALPHA, BETA).select("eid", "d")


def bp_strength_unfused(s, d):
    i = instance(s, d)
    edges, squares = bp.start(i.cand, checkpointed(_pairs(i)))
    return bp.strengths(edges, squares, ALPHA, BETA, fused=False).select("eid", "d")


def read_volume(s, d):
    """Rows of squares read for the strengths, by plan."""
    i = instance(s, d)
    rows = costs.read_volume(i.cand, checkpointed(_pairs(i)), BETA)
    return s.createDataFrame(sorted(rows.items()), "plan string, n_rows long")


def problem_size(s, d):
    """Candidates, non-zeros of the square table, and the most of one row."""
    i = instance(s, d)
    return overlap.stats(checkpointed(_pairs(i)), i.cand)


def other_max_row(s, d):
    return bp.other_max(instance(s, d).cand, "w", "u", "om").select("eid", "om")


def other_max_col(s, d):
    return bp.other_max(instance(s, d).cand, "w", "v", "om").select("eid", "om")


def bp_pair_update(s, d):
    return _iter(instance(s, d), 1)[1]


def match_dominant(s, d):
    return matching.dominant(instance(s, d).cand).select("eid", "u", "v", "w")


def match_dominant_rounds(s, d):
    """Matching of the messages after one iteration, by rounds down to the last 50 edges."""
    now = checkpointed(_iter(instance(s, d), 1)[0].select("eid", "u", "v", F.col("yc").alias("w")))
    return matching.dominant(now, finish=50).select("eid", "u", "v", "w")


def match_frontier(s, d):
    """Rounds, active edges and vertices that point anew."""
    history: list = []
    matching.dominant(instance(s, d).cand, finish=0, history=history)
    return s.createDataFrame(history, "round int, active long, anew long")


def match_phase1(s, d):
    return matching.mutual(instance(s, d).cand.withColumn("side", F.lit("w"))).select("eid")


def round_y_z(s, d):
    m = bp.rounded(checkpointed(_iter(instance(s, d), 2)[0]))
    return m.select("side", "eid")


def bp_history(s, d):
    i = instance(s, d)
    pairs = checkpointed(_pairs(i))
    out = None
    edges, squares = bp.start(i.cand, pairs)
    for p in (1, 2, 3):
        edges, squares = bp.step(edges.select("eid", "u", "v", "w", "y", "z"), squares, ALPHA, BETA, GAMMA**p, False)
        edges, squares = checkpointed(edges), checkpointed(squares)
        one = score.by_side(checkpointed(bp.rounded(edges)), i.cand, pairs, ALPHA, BETA).withColumn("p", F.lit(p))
        out = one if out is None else out.unionByName(one)
    return out


def objective(s, d):
    i = instance(s, d)
    return score.objective(checkpointed(matching.dominant(i.cand)), i.cand, _pairs(i), ALPHA, BETA)


def degree_bins(s, d):
    return skew.bins(S.degrees(S.supp_cosupply(s, d)))


def lane_utilisation(s, d):
    return skew.utilisation(S.degrees(S.supp_cosupply(s, d)))


def baseline_nearest(s, d):
    """The most similar vertex by the vectors themselves."""
    i = instance(s, d)
    return sparsify.nearest(i.ya, i.yb, 1, side="left").select("u", "v")


def baseline_nearest_matched(s, d):
    """The same made one-to-one: a matching of the similarities."""
    i = instance(s, d)
    return baselines.embedding_only(checkpointed(sparsify.finalise(sparsify.nearest(i.ya, i.yb, 10), i.n, F.col("sim"))), one_to_one=True)


NOISE = 10
#: Message passing alone, on weights and damping that are exact, so that SQL gives the same.
EXACT = {"gamma": GAMMA, "iterations": 3, "floor_zero": False, "score_initial": False, "exact_weights": True, "plan": "via_a"}


def _aligned(s, d, engine, given):
    i = instance(s, d, percent=NOISE)
    cfg = alignment.AlignConfig(embedding="propagated", options={"engine": engine}, **EXACT)
    return alignment.align(i.a, i.b, cfg, i.ya.select("id"), i.yb.select("id"), given=(i.ya, i.yb) if given else None).mapping.select("u", "v")


def align_given(s, d):
    """The pipeline on given vectors and a noisy copy: candidates, squares, message passing alone, mapping."""
    return _aligned(s, d, "task", True)


def align_given_tables(s, d):
    """The same, iterated on tables."""
    return _aligned(s, d, "tables", True)


def align_end_to_end(s, d):
    """From the edges of both graphs alone: embedding and all."""
    return _aligned(s, d, "task", False)


def align_complete(s, d):
    """The pipeline on the complete candidate graph of G3, beside the sparse one: candidates, squares, score."""
    a = checkpointed(S.supp_cosupply(s, d))
    v = checkpointed(alignment.vertices_of(a))
    n = (v.agg(F.max("id")).first()[0] or 0) + 1
    b = checkpointed(S.permuted(S.thinned(a, NOISE), n))
    vb, truth, rows = v.select(_moved(n).alias("id")), v.select(F.col("id").alias("u"), _moved(n).alias("v")), []
    size = v.count()
    for name, how in (("complete", {"density": 1.0}), ("sparse", {"k": 10})):
        r = alignment.align(a, b, alignment.AlignConfig(embedding="propagated", **how), v, vb)
        m = score.scores(a, b, r.mapping, size, size).first()
        rows.append((name, r.candidates.count(), r.squares.count(), m.ncv_gs3, score.node_accuracy(r.mapping, truth).first()[0]))
    return s.createDataFrame(rows, "candidates_of string, candidates long, squares long, ncv_gs3 double, accuracy double")


def _moved(n):
    return F.pmod(F.col("id") * factor(n) + 7, F.lit(n)).cast("long")


def align_unequal(s, d):
    """G1 against a copy without every tenth vertex: what is mapped, how much of it rightly, and the score."""
    i = instance(s, d)
    keep = i.truth.where("u % 10 <> 0").select("u", "v")
    b = checkpointed(i.b.join(keep.select(F.col("v").alias("src")), "src", "left_semi").join(keep.select(F.col("v").alias("dst")), "dst", "left_semi").select("src", "dst"))
    vb = keep.select(F.col("v").alias("id"))
    r = alignment.align(i.a, b, alignment.AlignConfig(), i.ya.select("id"), vb)
    return score.node_accuracy(r.mapping, keep).join(score.scores(i.a, b, r.mapping, i.n, vb.count()).select("ncv", "gs3", "ncv_gs3")).join(r.mapping.agg(F.count("*").alias("mapped")))


def align_temporal(s, d):
    """Successions of the first half of the month against those of the second; the same user is the truth."""
    t = checkpointed(temporal_pair(s, d))
    a, b = (checkpointed(t.where(q).select("src", "dst")) for q in ("halves <> 2", "halves <> 1"))
    v = checkpointed(alignment.vertices_of(a.unionByName(b)))
    r = alignment.align(a, b, alignment.AlignConfig(embedding="propagated"), v, v)
    n = v.count()
    return score.node_accuracy(r.mapping, v.select(F.col("id").alias("u"), F.col("id").alias("v"))).join(score.scores(a, b, r.mapping, n, n).select("ncv_gs3", "ec"))


def _measured(s, d, percent, alone=False):
    i = instance(s, d, percent=percent)
    m = checkpointed(matching.dominant(i.cand))
    return i, m


def align_vs_baseline(s, d):
    """Noise, method, accuracy, score and gain over the nearest vector, on G2 with vectors computed from each graph.

    nearest: the most similar vertex; weight_only: matching of the weights; message_passing: the pipeline's best without those.
    """
    a = checkpointed(S.part_copurchase(s, d))
    v = checkpointed(alignment.vertices_of(a))
    n, size, rows = (v.agg(F.max("id")).first()[0] or 0) + 1, v.count(), []
    vb, truth = checkpointed(v.select(_moved(n).alias("id"))), v.select(F.col("id").alias("u"), _moved(n).alias("v"))
    for percent in (0, NOISE):
        b = checkpointed(S.permuted(S.thinned(a, percent), n))
        r = alignment.align(a, b, alignment.AlignConfig(score_initial=False), v, vb)
        base = None
        for name, m in (("nearest", baselines.embedding_only(r.candidates)), ("weight_only", matching.dominant(r.candidates)), ("message_passing", r.mapping)):
            m = checkpointed(m.select("u", "v"))
            got = score.scores(a, b, m, size, size).first()
            base = got.ncv_gs3 if base is None else base
            rows.append((percent, name, score.node_accuracy(m, truth).first()[0], got.ncv_gs3, got.ec, score.improvement(got.ncv_gs3, base)))
    return s.createDataFrame(rows, "noise int, method string, accuracy double, ncv_gs3 double, ec double, gain double")


def ncv_gs3(s, d):
    i, m = _measured(s, d, 10)
    row = score.scores(i.a, i.b, m, i.n, i.n)
    return row.select(*[F.round(c, 9).alias(c) for c in row.columns])


def is_matching(s, d):
    return score.is_matching(_measured(s, d, 0)[1])


def node_accuracy(s, d):
    i, m = _measured(s, d, 10)
    return score.node_accuracy(m, i.truth)


def candidate_recall(s, d):
    i = instance(s, d, k=3)
    return score.candidate_recall(i.cand, i.truth)


def neighbourhood_consistency(s, d):
    i, m = _measured(s, d, 10)
    return score.neighbourhood(i.a, i.b, m).select("u", F.round("mnc", 9).alias("mnc"))


def accuracy_by_label(s, d):
    i, m = _measured(s, d, 0)
    lab = S.table(s, d, "embeddings", "vec_id", "label")
    hit = i.truth.join(m.select("u", F.col("v").alias("got")), "u", "left").join(lab, F.col("u") == F.col("vec_id"))
    return hit.groupBy("label").agg(F.count("*").alias("n"), F.sum(F.when(F.col("got") == F.col("v"), 1).otherwise(0)).alias("right"))


def accuracy_rollup(s, d):
    i, m = _measured(s, d, 0)
    lab = S.table(s, d, "embeddings", "vec_id", "label").select("vec_id", "label", (F.col("vec_id") % 3).alias("part"))
    hit = i.truth.join(m.select("u", F.col("v").alias("got")), "u", "left").join(lab, F.col("u") == F.col("vec_id"))
    return hit.rollup("label", "part").agg(F.count("*").alias("n"), F.sum(F.when(F.col("got") == F.col("v"), 1).otherwise(0)).alias("right"))


def _grouped(grouped, b, *sums):
    """Sums by sets of width and lanes; the whole's row is there for an empty table too, as in SQL."""
    parts = grouped.agg(*sums, F.grouping_id().alias("g")).where("g < 3").drop("g")
    whole = b.agg(*sums)
    return parts.unionByName(whole.select(F.lit(None).cast("int").alias("width"), F.lit(None).cast("string").alias("lanes"), *whole.columns))


def degree_cube(s, d):
    b = checkpointed(skew.bins(S.degrees(S.supp_cosupply(s, d))))
    return _grouped(b.cube("width", "lanes"), b, F.count("*").alias("n"), F.sum("degree").alias("ends"))


def degree_quantiles(s, d):
    g = S.degrees(S.part_copurchase(s, d))
    return g.agg(*[F.percentile("degree", F.lit(q)).alias(f"p{int(q * 100)}") for q in (0.25, 0.5, 0.75, 0.9)])


def conserved_edges(s, d):
    i, m = _measured(s, d, 10)
    return score.conserved(i.a, i.b, m)


def lost_edges(s, d):
    i, m = _measured(s, d, 10)
    return i.a.exceptAll(score.conserved(i.a, i.b, m).select("src", "dst"))


def unmatched_vertices(s, d):
    """Vertices left without a partner where every seventh lacks its true one among the candidates."""
    i = instance(s, d, k=1)
    least = i.cand.join(i.truth.where("u % 7 = 0"), ["u", "v"], "left_anti")
    return i.ya.select(F.col("id").alias("u")).join(matching.dominant(least), "u", "left_anti")


def filter_candidates(s, d):
    return instance(s, d).cand.where("w between 0.75 and 0.95")


def adjacency_lists(s, d):
    return S.symmetric(S.supp_cosupply(s, d)).groupBy("x").agg(F.array_join(F.array_sort(F.collect_list("n")), ",").alias("neighbours"))


def distinct_neighbours(s, d):
    e = S.table(s, d, "lineitem", "l_suppkey", "l_partkey")
    return e.groupBy("l_suppkey").agg(F.countDistinct("l_partkey").alias("parts"))


def rank_variants(s, d):
    c = instance(s, d).cand
    w = W.partitionBy("u").orderBy(F.desc("w"), "v")
    return c.select("eid", F.row_number().over(w).alias("rn"), F.rank().over(W.partitionBy("u").orderBy(F.desc("w"))).alias("rk"), F.dense_rank().over(W.partitionBy("u").orderBy(F.desc("w"))).alias("dr"), F.ntile(3).over(w).alias("nt"))


def running_best(s, d):
    h = bp_history(s, d)
    return h.select("p", "side", "objective", F.max("objective").over(W.partitionBy("side").orderBy("p").rowsBetween(W.unboundedPreceding, 0)).alias("best"))


def top_overlap_edges(s, d):
    return overlap_row_degree(s, d).orderBy(F.desc("squares"), "eid").limit(20)


def score_pivot(s, d):
    h = bp_history(s, d).select("p", "side", "objective")
    return h.groupBy("p").pivot("side", ["y", "z"]).agg(F.first("objective"))


def density_sweep(s, d):
    """Candidates, squares and recall at several densities."""
    i, percents = instance(s, d), (1.0, 2.5, 5.0, 10.0, 25.0)
    rows = overlap.counted(i.a, i.b, i.ya, i.yb, i.truth, [sparsify.kept_of(p / 100, i.n) for p in percents])
    return rows.select(F.element_at(F.array(*map(F.lit, percents)), F.col("place") + 1).alias("percent"), "candidates", "squares", "recall")


def permuted_graph(s, d):
    return S.permuted(S.emb_knn(s, d), S.vectors(s, d).count())


def noisy_graph(s, d):
    return S.thinned(S.emb_knn(s, d), 20)


def unequal_pair(s, d):
    return S.emb_knn(s, d).where("src % 10 <> 0 and dst % 10 <> 0")


def temporal_pair(s, d):
    """Succession edges of the first and the second half of the month, and whether both have them."""
    e = S.table(s, d, "events", "event_id", "ts", "user_id")
    half = lambda q: S.canonical(S.successions(e.where(q), 20))
    one, two = half("ts < timestamp'2024-01-16'").withColumn("x", F.lit(1)), half("ts >= timestamp'2024-01-16'").withColumn("x", F.lit(2))
    return one.unionByName(two).groupBy("src", "dst").agg(F.sum("x").alias("halves"))


def embed_degree_profile(s, d):
    g = S.supp_cosupply(s, d)
    return embed.degree_profile(g, alignment.vertices_of(g))


def embed_walk_matrix(s, d):
    g = checkpointed(S.supp_cosupply(s, d))
    return embed.walk_step(g, embed.walk_step(g)).select("x", "y", F.round("p", 9).alias("p"))


def embed_proximity(s, d):
    g = checkpointed(S.emb_knn(s, d))
    return embed.proximity(g, S.vectors(s, d).select("id"), dim=16)


def embed_subspace(s, d):
    g = checkpointed(S.emb_knn(s, d))
    return embed.proximity(g, S.vectors(s, d).select("id"), dim=8, method="subspace_iter", rounds=3)


def embed_propagated(s, d):
    """The propagated features of G1, a row for each number."""
    y = embed.propagated(checkpointed(S.emb_knn(s, d)), S.vectors(s, d).select("id"))
    return y.select("id", F.posexplode("vec").alias("k", "x")).select("id", "k", F.round("x", 6).alias("x"))


def sinkhorn_step(s, d):
    """Two sweeps over all candidates."""
    return embed.sinkhorn(instance(s, d).cand.select("u", "v", (1 - F.col("w")).alias("cost")), 0.5, 2).select("u", "v", F.round("p", 8).alias("p"))


def gram_matrix(s, d):
    """What the rotation is fitted from: the sum over all true pairs of one vector times the other."""
    i = instance(s, d)
    pairs = i.truth.join(i.ya.toDF("u", "vec"), "u").join(i.yb.toDF("v", "other"), "v")
    g = embed.gram(pairs, "other")
    return s.createDataFrame([(j, k, round(float(g[j, k]), 6)) for j in range(len(g)) for k in range(len(g))], "i int, j int, s double")


def procrustes_residual(s, d):
    """Over all vectors: the largest errors of orthogonality, and of a random rotation that is found again."""
    import numpy as np

    g = embed.gram(S.vectors(s, d))
    q0 = embed.orthogonal_polar(np.random.default_rng(3).normal(size=g.shape))
    q = embed.orthogonal_polar(g @ q0)
    return s.createDataFrame([(float(np.abs(q.T @ q - np.eye(len(q))).max()), float(np.abs(q - q0).max()))], "orthogonal double, recovered double")


def half_approx_ratio(s, d):
    """Weight of the half-approximate matching over the exact one's, of all candidates."""
    return score.approximation(instance(s, d).cand)


def cosine_pairs(s, d):
    """Similarity of the ends of every candidate."""
    i = instance(s, d)
    p = i.cand.join(i.ya.toDF("u", "a"), "u").join(i.yb.toDF("v", "b"), "v")
    return p.select("u", "v", F.round(cosine(F.col("a"), F.col("b")), 6).alias("sim"))


def partition_work(s, d):
    """Strategy, rows of the fullest partition and of all on average: ends of G3's edges dealt to 8 partitions."""
    ends, out = S.symmetric(checkpointed(S.supp_cosupply(s, d))), None
    for how in ("none", "row", "binned"):
        one = skew.work(ends, "x", 8, how)
        out = one if out is None else out.unionByName(one)
    return out


def label_centroids(s, d):
    """Mean vector of each label, a row for each place in it."""
    sums = embed.vector_sums(S.vectors(s, d).join(S.table(s, d, "embeddings", "vec_id", "label").withColumnRenamed("vec_id", "id"), "id"), "label")
    return sums.select("label", "n", F.posexplode("vec").alias("place", "x")).select("label", "place", "n", F.round(F.col("x") / F.col("n"), 6).alias("mean"))


def name_weights(s, d):
    """Prior weights of the pairs that G3 joins, from the suppliers' names."""
    names = S.table(s, d, "supplier", "s_suppkey", "s_name")
    pairs = S.supp_cosupply(s, d).toDF("u", "v")
    return sparsify.weighed_by_name(pairs, names, names).select("u", "v", F.round("sim", 6).alias("sim"))


def label_profile(s, d):
    """Each vertex of G1: labels among its neighbours, and those that it has more than once with their numbers, as a map."""
    labels = S.table(s, d, "embeddings", "vec_id", "label").toDF("n", "label")
    each = S.symmetric(S.emb_knn(s, d)).join(labels, "n").groupBy("x", "label").agg(F.count("*").alias("c"))
    maps = each.groupBy("x").agg(F.map_from_entries(F.array_sort(F.collect_list(F.struct("label", "c")))).alias("m"))
    often = F.map_entries(F.map_filter("m", lambda k, c: c > 1))
    return maps.select("x", F.size("m").alias("labels"), F.array_join(F.transform(often, lambda e: F.concat_ws(":", e["key"], e["value"])), ",").alias("often"))


def accuracy_by_region(s, d):
    """G3 against a noisy copy: how many suppliers of each region are mapped rightly."""
    a = checkpointed(S.supp_cosupply(s, d))
    v = checkpointed(alignment.vertices_of(a))
    n = (v.agg(F.max("id")).first()[0] or 0) + 1
    b = checkpointed(S.permuted(S.thinned(a, NOISE), n))
    m = alignment.align(a, b, alignment.AlignConfig(embedding="propagated"), v, v.select(_moved(n).alias("id"))).mapping
    right = v.select(F.col("id").alias("u"), _moved(n).alias("v")).join(m.select("u", "v", F.lit(1).alias("ok")), ["u", "v"], "left")
    region = S.table(s, d, "supplier", "s_suppkey", "s_nationkey").join(F.broadcast(S.table(s, d, "nation", "n_nationkey", "n_regionkey")), F.col("s_nationkey") == F.col("n_nationkey"), "left")
    return right.join(region, F.col("u") == F.col("s_suppkey"), "left").groupBy(F.col("n_regionkey").alias("region")).agg(F.count("*").alias("n"), F.count("ok").alias("right"))


def degree_grouping_sets(s, d):
    b = checkpointed(skew.bins(S.degrees(S.supp_cosupply(s, d))))
    return _grouped(b.groupingSets([["width"], ["lanes"], []], "width", "lanes"), b, F.count("*").alias("n"), F.max("degree").alias("most"))


def graph_attachment(s, d):
    """The grown graph whose vertices are all parts, 3 picks each."""
    return S.part_attachment(s, d, 3)


def line_shingles(s, d):
    lines = S.table(s, d, "documents", "doc_id", "text").select("doc_id", F.explode(F.split("text", "\n")).alias("line")).where(F.length("line") >= 20)
    return lines.groupBy(F.md5("line").alias("line")).agg(F.countDistinct("doc_id").alias("docs")).where("docs > 1")


def href_extract(s, d):
    h = S.table(s, d, "pages", "page_id", "html").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    return h.groupBy("page_id").agg(F.count("*").alias("links"), F.countDistinct("href").alias("targets"))


def props_json(s, d):
    return S.table(s, d, "events", "event_type", "props").select("event_type", F.from_json("props", "k int").alias("p")).groupBy("event_type").agg(F.sum("p.k").alias("total"), F.count("p.k").alias("n"))


def event_interval_pairs(s, d):
    """Pairs of events of one user within 30 minutes: buckets of that length, and the next one."""
    e = S.table(s, d, "events", "event_id", "ts", "user_id").select("event_id", "user_id", F.unix_micros(F.col("ts").cast("timestamp")).alias("us")).withColumn("b", F.floor(F.col("us") / 1_800_000_000))
    near = e.select(F.col("event_id").alias("e2"), "user_id", F.col("us").alias("us2"), F.explode(F.array(F.col("b"), F.col("b") - 1)).alias("b"))
    return e.join(near, ["user_id", "b"]).where("us2 - us between 0 and 1800000000 and (us < us2 or event_id < e2)").select(F.col("event_id").alias("e1"), "e2")


def event_asof(s, d):
    """For every purchase the user's last view before it (by time, then id), by one window and no range join."""
    e = S.table(s, d, "events", "event_id", "ts", "user_id", "event_type")
    kinds = "event_type"
    w = W.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(W.unboundedPreceding, -1)
    return e.withColumn("last_view", F.last(F.when(F.col(kinds) == "view", F.col("event_id")), ignorenulls=True).over(w)).where("event_type = 'purchase'").select("event_id", "last_view")


def turn_graph(s, d):
    """How often one role's turn follows another's."""
    c = S.table(s, d, "conversations", "conv_id", "turn", "role")
    w = W.partitionBy("conv_id").orderBy("turn", "role")
    return c.select(F.lag("role").over(w).alias("before"), "role").where("before is not null").groupBy("before", "role").agg(F.count("*").alias("n"))


def _events(s, d):
    return S.table(s, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))


def events_tumbling(s, d):
    return windows.tumbling(_events(s, d)).select(F.unix_seconds("start").alias("start_s"), "event_type", "n", F.round("total", 3).alias("total"))


def events_sliding(s, d):
    return windows.sliding(_events(s, d)).select(F.unix_seconds("start").alias("start_s"), "n")


def events_session(s, d):
    return windows.sessions(_events(s, d)).select("user_id", F.unix_micros("start").alias("start_us"), F.unix_micros("stop").alias("stop_us"), "n")


GRAPHS = {"graph_emb_knn": S.emb_knn, "graph_part_copurchase": S.part_copurchase, "graph_supp_cosupply": S.supp_cosupply, "graph_doc_shared_line": S.doc_shared_line, "graph_user_succession": S.user_succession, "graph_page_shared_link": S.page_shared_link, "graph_nation_trade": S.nation_trade}

QUERIES = GRAPHS | {
    f.__name__: f
    for f in (
        permuted_graph, noisy_graph, unequal_pair, temporal_pair, embed_degree_profile, embed_walk_matrix, embed_proximity, embed_subspace, embed_propagated, graph_attachment, sinkhorn_step, gram_matrix, procrustes_residual,
        knn_candidates, density_candidates, complete_candidates, prior_candidates, merge_candidates, filter_candidates, density_sweep,
        overlap_pairs, overlap_row_degree, top_overlap_edges, bp_bound, bp_strength, bp_strength_unfused, read_volume, problem_size, other_max_row, other_max_col, bp_iter1, bp_pair_update, bp_iter3, bp_history, running_best, score_pivot, round_y_z,
        match_dominant, match_dominant_rounds, match_frontier, match_phase1, objective, degree_bins, lane_utilisation, baseline_nearest, baseline_nearest_matched, half_approx_ratio, align_given, align_given_tables, align_end_to_end, align_complete, align_unequal, align_temporal, align_vs_baseline,
        ncv_gs3, is_matching, node_accuracy, candidate_recall, neighbourhood_consistency, accuracy_by_label, accuracy_rollup, conserved_edges, lost_edges, unmatched_vertices,
        label_centroids, label_profile, name_weights, accuracy_by_region, degree_cube, degree_grouping_sets, partition_work, degree_quantiles, adjacency_lists, distinct_neighbours, rank_variants, cosine_pairs, line_shingles, href_extract, props_json, event_interval_pairs, event_asof, turn_graph, events_tumbling, events_sliding, events_session,
    )
}
