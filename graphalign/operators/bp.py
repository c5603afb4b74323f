"""Message passing over candidates and squares.

Candidates are rows (eid, u, v, w, y, z); a square is one row (e, f, s_ef, s_fe) with e < f that
holds both directions, so that transposing is reading the other column.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.columns import bounded, damped
from ..session import checkpointed, forget
from . import bounded as bounded_task
from . import matching, score


def start(cand: DataFrame, pairs: DataFrame) -> tuple[DataFrame, DataFrame]:
    zero = F.lit(0.0)
    return cand.select("eid", "u", "v", "w", zero.alias("y"), zero.alias("z")), pairs.select("e", "f", zero.alias("s_ef"), zero.alias("s_fe"))


def other_max(edges: DataFrame, value: str, key: str, name: str, floor_zero: bool = False) -> DataFrame:
    """The largest value of the others at the same vertex; 0 where there is no other, equal ones count."""
    w = W.partitionBy(key).orderBy(F.desc(value), "eid")
    whole = w.rowsBetween(W.unboundedPreceding, W.unboundedFollowing)
    first, second = F.first(value).over(whole), F.nth_value(value, 2).over(whole)
    got = F.when(F.row_number().over(w) == 1, F.coalesce(second, F.lit(0.0))).otherwise(first)
    return edges.withColumn(name, F.greatest(F.lit(0.0), got) if floor_zero else got)


def strengths(edges: DataFrame, squares: DataFrame, alpha: float, beta: float, fused: bool = True) -> DataFrame:
    """edges with d: the weighted score plus all bounded messages.

    Fused, messages are only ever an expression inside the sum, so the squares are read once;
    otherwise they are written first and read again.
    """
    f = squares.select("e", "f", bounded(beta, F.col("s_fe")).alias("f_ef"), bounded(beta, F.col("s_ef")).alias("f_fe"))
    if not fused:
        f = checkpointed(f)
    ends = F.array(F.struct(F.col("e").alias("eid"), F.col("f_ef").alias("m")), F.struct(F.col("f").alias("eid"), F.col("f_fe").alias("m")))
    sums = f.select(F.explode(ends).alias("x")).groupBy("x.eid").agg(F.sum("x.m").alias("m"))
    return edges.join(sums, "eid", "left").withColumn("d", F.lit(float(alpha)) * F.col("w") + F.coalesce("m", F.lit(0.0))).drop("m")


def messages(edges: DataFrame, floor_zero: bool) -> DataFrame:
    """edges with d: the undamped yc and zc from the states of the iteration before."""
    both = other_max(other_max(edges, "z", "v", "om_z", floor_zero), "y", "u", "om_y", floor_zero)
    return both.withColumn("yc", F.col("d") - F.col("om_z")).withColumn("zc", F.col("d") - F.col("om_y")).drop("om_z", "om_y")


def pair_messages(squares: DataFrame, edges: DataFrame, beta: float) -> DataFrame:
    """squares with the undamped c_ef, c_fe: what both ends say, less the message that came."""
    t = edges.select("eid", (F.col("yc") + F.col("zc") - F.col("d")).alias("t"))
    both = squares.join(t.toDF("e", "t_e"), "e").join(t.toDF("f", "t_f"), "f")
    return both.select("e", "f", "s_ef", "s_fe", (F.col("t_e") - bounded(beta, F.col("s_fe"))).alias("c_ef"), (F.col("t_f") - bounded(beta, F.col("s_ef"))).alias("c_fe"))


def step(edges: DataFrame, squares: DataFrame, alpha: float, beta: float, g: float, floor_zero: bool = True, fused: bool = True) -> tuple[DataFrame, DataFrame]:
    """One iteration.  edges come back with d, yc, zc and the damped y, z; squares with damped states."""
    now = messages(strengths(edges, squares, alpha, beta, fused), floor_zero)
    sq = pair_messages(squares, now, beta)
    now = now.withColumn("y", damped(F.col("yc"), F.col("y"), g)).withColumn("z", damped(F.col("zc"), F.col("z"), g))
    return now, sq.select("e", "f", damped(F.col("c_ef"), F.col("s_ef"), g).alias("s_ef"), damped(F.col("c_fe"), F.col("s_fe"), g).alias("s_fe"))


def damping(kind: str, gamma: float, p: int) -> float:
    return {"power": gamma**p, "constant": gamma, "none": 1.0}[kind]


def iterated(cand: DataFrame, pairs: DataFrame, alpha: float, beta: float, gamma: float, iterations: int, floor_zero: bool = False) -> tuple[DataFrame, DataFrame]:
    """So many iterations in one plan, for short runs."""
    edges, squares = start(cand, pairs)
    for p in range(1, iterations + 1):
        edges, squares = step(edges.select("eid", "u", "v", "w", "y", "z"), squares, alpha, beta, gamma**p, floor_zero)
    return edges, squares


@dataclass
class Result:
    mapping: DataFrame | None
    best: float
    history: list = field(default_factory=list)  # iteration, side, weight, overlaps, objective
    rounds: list = field(default_factory=list)  # iteration, and what matching.dominant() tells of its rounds; of the tables engine


def rounded(now: DataFrame, finish: int = matching.FINISH, history: list | None = None) -> DataFrame:
    """Matchings of the undamped y and z, both in one loop, told apart by side."""
    sides = F.array(F.struct(F.lit("y").alias("side"), F.col("yc").alias("m")), F.struct(F.lit("z").alias("side"), F.col("zc").alias("m")))
    return matching.dominant(now.select("eid", "u", "v", F.explode(sides).alias("s")).select("eid", "u", "v", "s.side", "s.m"), "m", 0.0, finish, history)


def align(cand: DataFrame, pairs: DataFrame, alpha: float = 1.0, beta: float = 2.0, gamma: float = 0.9, iterations: int = 20, floor_zero: bool = True, damping_kind: str = "power", score_initial: bool = False, patience: int | None = None, fused: bool = True, seconds: float | None = None, overlap_only: bool = False, engine: str = "auto") -> Result:
    """Iterates, rounds after each update and keeps the best matching of any step (the earliest of equals, y before z).

    engine: tables (each generation is written to the checkpoint folder, two numbers a side reach
    the driver), task (one task, for instances within bounded's limits), or auto, which checks them.
    """
    import time

    if engine == "task" and seconds is not None:
        raise ValueError("a budget of seconds needs the engine 'tables'")
    cand, pairs = checkpointed(cand), checkpointed(pairs)
    result, began, last = Result(None, 0.0), time.time(), 0
    if engine == "task" or engine == "auto" and seconds is None and bounded_task.fits(cand, pairs):
        weights = [damping(damping_kind, gamma, p) for p in range(1, iterations + 1)]
        m, history = bounded_task.align(cand, pairs, alpha=alpha, beta=beta, weights=weights, floor_zero=floor_zero, overlap_only=overlap_only, score_initial=score_initial, patience=patience)
        return Result(m, max([0.0, *(h[4] for h in history)]), history)

    def judge(m: DataFrame, p: int) -> None:
        nonlocal last
        rows = {r.side: r for r in score.by_side(m, cand, pairs, 0.0 if overlap_only else alpha, beta).collect()}
        for side in sorted(rows):
            r = rows[side]
            result.history.append((p, side, r.weight, r.overlaps, r.objective))
            if r.objective > result.best:
                result.best, result.mapping, last = r.objective, m.where(F.col("side") == side).drop("side"), p

    if beta == 0 or score_initial:
        judge(checkpointed(matching.dominant(cand.withColumn("side", F.lit("w")))), 0)
        if beta == 0:
            return result
    edges, squares = start(cand, pairs)
    old, rounds = (), []
    for p in range(1, iterations + 1):
        now, after = step(edges, squares, alpha, beta, damping(damping_kind, gamma, p), floor_zero, fused)
        now, after = checkpointed(now), checkpointed(after)
        judge(checkpointed(rounded(now, history=rounds)), p)
        forget(*old)
        result.rounds += [(p, *r) for r in rounds]
        rounds.clear()
        squares, old = after, (now, after)
        edges = now.select("eid", "u", "v", "w", "y", "z")
        if patience is not None and p - last >= patience or seconds is not None and time.time() - began > seconds:
            break
    if result.mapping is None:
        result.mapping = cand.select("eid", "u", "v", "w").where("false")
    return result
