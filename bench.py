"""Times the headline queries and prints one JSON line.

BENCH_SF_DIR: tables (default sf0.1); BENCH_CPUS: cores.  python bench.py --sweep also writes the
density and noise tables to standard error.
"""

from __future__ import annotations

import json
import os
import sys
import time

sys.path.insert(0, os.path.dirname(os.path.abspath(__file__)))
os.environ["PYTHONPATH"] = os.pathsep.join([sys.path[0], os.environ.get("PYTHONPATH", "")])

from pyspark.sql import functions as F  # noqa: E402

from graphalign.functions.columns import affine  # noqa: E402
from graphalign.operators import baselines, bp, matching, overlap, score, sparsify  # noqa: E402
from graphalign.plans import alignment, catalog  # noqa: E402
from graphalign.session import checkpointed, local_session  # noqa: E402
from graphalign.sources import tables as S  # noqa: E402

FOLDER = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = int(os.environ.get("BENCH_CPUS", "4"))
HEADLINES = ("graph_emb_knn", "graph_part_copurchase", "graph_supp_cosupply", "graph_user_succession", "knn_candidates", "overlap_pairs", "bp_iter3", "match_dominant", "objective", "ncv_gs3", "align_given", "degree_bins", "events_session")


def timed(f):
    t = time.time()
    out = f()
    return out, round(time.time() - t, 3)


def blocks(spark, n: int, m: int, iterations: int = 20) -> dict:
    """A grown graph and its permutation without a tenth of its edges: seconds and scores of each block of the pipeline.

    Message passing and matching apart, the sums of messages fused and unfused, and the embedding-only way beside the whole.
    """
    a = checkpointed(S.attachment(spark, n, m))
    b = checkpointed(S.permuted(S.thinned(a, 10), n))
    v = spark.range(n)
    vb = v.select(affine(F.col("id"), n).alias("id"))
    cfg = alignment.AlignConfig(embedding="propagated")
    (ya, yb), t_embed = timed(lambda: alignment.embedded(a, b, cfg, v, vb))
    cand, t_cand = timed(lambda: alignment.candidates(ya, yb, cfg, n))
    if (found := cand.count()) < cfg.k * n:
        raise RuntimeError(f"{found} candidates of {n} vertices: fewer than the {cfg.k} of each")
    base, t_base = timed(lambda: checkpointed(baselines.embedding_only(cand)))
    pairs, t_squares = timed(lambda: checkpointed(overlap.squares(a, b, cand, "via_a")))
    edges, squares = bp.start(cand, pairs)
    sums = {f"strength_{name}_s": timed(lambda f=fused: bp.strengths(edges, squares, 1.0, 2.0, fused=f).write.format("noop").mode("overwrite").save())[1] for name, fused in (("fused", True), ("unfused", False))}
    result, t_bp = timed(lambda: bp.align(cand, pairs, iterations=iterations, score_initial=True))
    once, t_step = timed(lambda: checkpointed(bp.step(edges, squares, 1.0, 2.0, 0.9)[0]))
    _, t_match = timed(lambda: bp.rounded(once).count())
    score_of = lambda x: round(score.scores(a, b, x, n, n).first().ncv_gs3, 4)
    new, old = score_of(result.mapping), score_of(base)
    return {
        "vertices": n, "edges": a.count(), "candidates": found, "squares": pairs.count(), "embed_s": t_embed, "candidates_s": t_cand, "squares_s": t_squares, "bp_and_match_s": t_bp, "table_step_s": t_step, "table_match_s": t_match, **sums,
        "embedding_only_s": round(t_embed + t_cand + t_base, 3), "pipeline_s": round(t_embed + t_cand + t_squares + t_bp, 3), "ncv_gs3": new, "embedding_only_ncv_gs3": old, "gain": round(score.improvement(new, old), 4),
    }


def sweep(spark, budget: float = 120.0) -> list[dict]:
    """Score and seconds by density, with a tenth of the edges of B gone: G1, G2, G3 and a grown graph.  A run beyond the budget ends the graph's row."""
    out = []
    for name, make in (("G1", lambda: S.emb_knn(spark, FOLDER)), ("G2", lambda: S.part_copurchase(spark, FOLDER)), ("G3", lambda: S.supp_cosupply(spark, FOLDER)), ("G8", lambda: S.attachment(spark, 4_000, 3))):
        a = checkpointed(make())
        v = checkpointed(alignment.vertices_of(a))
        n = (v.agg(F.max("id")).first()[0] or 0) + 1
        b = checkpointed(S.permuted(S.thinned(a, 10), n))
        vb, size = checkpointed(v.select(affine(F.col("id"), n).alias("id"))), v.count()
        ya, yb = alignment.embedded(a, b, alignment.AlignConfig(), v, vb)
        for percent in (1.0, 2.5, 5.0, 10.0, 25.0):
            r, seconds = timed(lambda p=percent: alignment.align(a, b, alignment.AlignConfig(density=p / 100), v, vb, given=(ya, yb)))
            score_of = lambda m: round(score.scores(a, b, m, size, size).first().ncv_gs3, 4)
            new, old = score_of(r.mapping), score_of(baselines.embedding_only(r.candidates))
            out.append({"graph": name, "vertices": size, "percent": percent, "candidates": r.candidates.count(), "squares": r.squares.count(), "s": seconds, "score": new, "nearest_score": old, "gain": round(score.improvement(new, old), 4), "finished": seconds <= budget})
            print(out[-1], file=sys.stderr, flush=True)
            if seconds > budget:
                break
    return out


def main() -> None:
    spark = local_session(CPUS, max(8, CPUS))
    spark.sparkContext.setLogLevel("ERROR")
    catalog.QUERIES["degree_bins"](spark, FOLDER).count()  # starts the JVM's and Python's workers
    times = {}
    for name in HEADLINES:
        _, times[name] = timed(lambda n=name: catalog.QUERIES[n](spark, FOLDER).write.format("noop").mode("overwrite").save())
    small, times["blocks_4000"] = timed(lambda: blocks(spark, 4_000, 3))
    large, times["blocks_8000"] = timed(lambda: blocks(spark, 8_000, 8))
    line = {"metric": "total seconds of the headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": FOLDER, "cpus": CPUS, "blocks": [small, large]}
    if "--sweep" in sys.argv:
        line["sweep"] = sweep(spark)
    print(json.dumps(line))


if __name__ == "__main__":
    main()
