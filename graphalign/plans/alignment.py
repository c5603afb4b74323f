"""The pipeline: two graphs in, a mapping with its measures out."""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import bp, embed, overlap, score, sparsify
from ..session import checkpointed, fits_broadcast


@dataclass
class AlignConfig:
    dim: int = 32
    window: int = 5
    embedding: str = "auto"
    init: str = "auto"
    refine: int = 1
    k: int = 10
    density: float | None = None
    side: str = "union"
    search: dict = field(default_factory=dict)
    plan: str = "auto"
    alpha: float = 1.0
    beta: float = 2.0
    gamma: float = 0.9
    iterations: int = 20
    floor_zero: bool = True
    score_initial: bool = True
    exact_weights: bool = False
    options: dict = field(default_factory=dict)


@dataclass
class AlignResult:
    mapping: DataFrame
    candidates: DataFrame
    squares: DataFrame
    best: float
    history: list


def vertices_of(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


def embedding_of(method: str, *sides: DataFrame) -> str:
    """The method; auto takes the factorisation of walks for both sides where both fit it, else the one of any size."""
    if method != "auto":
        return method
    return "walk_factor" if all(fits_broadcast(v, embed.DENSE) for v in sides) else "subspace_iter"


def embedded(a: DataFrame, b: DataFrame, cfg: AlignConfig, va: DataFrame, vb: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Vectors of both sides in one space."""
    graphs = [(a, va), (b, vb)]
    method = embedding_of(cfg.embedding, va, vb)
    if method in ("propagated", "structural"):
        ya, yb = (checkpointed(embed.proximity(g, v, method=method)) for g, v in graphs)
        return ya, yb
    y = [checkpointed(embed.proximity(g, v, cfg.dim, cfg.window, method)) for g, v in graphs]
    init = cfg.init if cfg.init != "auto" else "structural" if method == "walk_factor" else "anchors"
    f = [checkpointed(embed.propagated(g, v)) for g, v in graphs] if init != "identity" else [None, None]
    ya, yb, _ = embed.subspace_align(y[0], y[1], init, f[0], f[1], refine=cfg.refine, outer=15, sweeps=30)
    return checkpointed(ya), yb


def candidates(ya: DataFrame, yb: DataFrame, cfg: AlignConfig, n_b: int, prior: DataFrame | None = None) -> DataFrame:
    found = sparsify.by_density(ya, yb, cfg.density) if cfg.density else sparsify.nearest(ya, yb, cfg.k, cfg.side, **cfg.search)
    if prior is not None:
        found = sparsify.merged(found, sparsify.from_prior(prior))
    return checkpointed(sparsify.finalise(found, n_b, None if cfg.exact_weights else (F.col("sim") + 1) / 2))


def align(a: DataFrame, b: DataFrame, cfg: AlignConfig | None = None, va: DataFrame | None = None, vb: DataFrame | None = None, given: tuple[DataFrame, DataFrame] | None = None, prior: DataFrame | None = None) -> AlignResult:
    """Embeds and rotates (unless vectors are given), keeps candidates, lists squares, passes messages, rounds.

    The matching of the weights alone is scored first, so the result is never worse than it; with
    exact_weights the weights are on a grid on which sums are exact.
    """
    cfg = cfg or AlignConfig()
    a, b = checkpointed(a), checkpointed(b)
    va, vb = va or vertices_of(a), vb or vertices_of(b)
    ya, yb = given or embedded(a, b, cfg, va, vb)
    n_b = (vb.agg(F.max("id")).first()[0] or 0) + 1
    cand = candidates(ya, yb, cfg, n_b, prior)
    pairs = checkpointed(overlap.squares(a, b, cand, cfg.plan)) if cfg.beta else cand.select(F.col("eid").alias("e"), F.col("eid").alias("f")).where("false")
    got = bp.align(cand, pairs, cfg.alpha, cfg.beta, cfg.gamma, cfg.iterations, cfg.floor_zero, score_initial=cfg.score_initial, **cfg.options)
    return AlignResult(got.mapping, cand, pairs, got.best, got.history)


def measures(a: DataFrame, b: DataFrame, r: AlignResult, truth: DataFrame, n_a: int, n_b: int) -> DataFrame:
    return score.scores(a, b, r.mapping, n_a, n_b).join(score.node_accuracy(r.mapping, truth)).join(score.candidate_recall(r.candidates, truth)).join(sparsify.density(r.candidates, n_a, n_b))
