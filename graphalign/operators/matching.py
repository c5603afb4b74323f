"""Matchings of a weighted candidate graph.

dominant() is the half-approximation: an edge that is the heaviest at both of its ends joins the
matching, its ends leave, and so on.  All ties are broken by one order (weight, then the smaller
eid), so there always is such an edge and the result is the one that a sequential greedy gives.
"""

from __future__ import annotations

import heapq
import itertools

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import checkpointed, forget

FINISH = 200_000  # active edges that one task may finish


def pointers(edges: DataFrame, by: str) -> DataFrame:
    """Each vertex of one side with its heaviest edge."""
    top = edges.groupBy("side", by).agg(F.max(F.struct("w", (-F.col("eid")).alias("m"))).alias("t"))
    return top.select("side", by, (-F.col("t.m")).alias("eid"))


def mutual(edges: DataFrame) -> DataFrame:
    """Edges that both of their ends point to."""
    return edges.join(pointers(edges, "u").select("side", "eid"), ["side", "eid"], "left_semi").join(pointers(edges, "v").select("side", "eid"), ["side", "eid"], "left_semi")


def frontier(edges: DataFrame, points: DataFrame, by: str) -> DataFrame:
    """Vertices of one side whose edge in points is gone while others of theirs are still there: only those point anew."""
    lost = points.join(edges.select("side", "eid"), ["side", "eid"], "left_anti").select("side", by)
    return edges.select("side", by).distinct().join(lost, ["side", by], "left_semi")


def repointed(edges: DataFrame, points: DataFrame, by: str, moved: DataFrame) -> DataFrame:
    """The pointers on the edges that are left: those of moved vertices are found anew, the others stay."""
    kept = points.join(edges.select("side", "eid"), ["side", "eid"], "left_semi").select("side", by, "eid")
    return kept.unionByName(pointers(edges.join(moved, ["side", by], "left_semi"), by))


def retire(edges: DataFrame, matched: DataFrame) -> DataFrame:
    """Edges with neither end matched."""
    return edges.join(matched.select("side", "u"), ["side", "u"], "left_anti").join(matched.select("side", "v"), ["side", "v"], "left_anti")


def greedy(eid, u, v, w, least: float = 0.0) -> list[int]:
    """Sequential greedy on lists: places of the matched edges."""
    used_u, used_v, out = set(), set(), []
    for i in sorted(range(len(eid)), key=lambda i: (-w[i], eid[i])):
        if w[i] > least and u[i] not in used_u and v[i] not in used_v:
            used_u.add(u[i])
            used_v.add(v[i])
            out.append(i)
    return out


def _finish(edges: DataFrame, columns: list[str]) -> DataFrame:
    """Greedy on what is left, a bounded number of edges, one task a side; equal to further rounds."""

    def run(p: pd.DataFrame) -> pd.DataFrame:
        return p.iloc[greedy(p["eid"].tolist(), p["u"].tolist(), p["v"].tolist(), p["w"].tolist(), float("-inf"))][columns]

    return edges.select(*columns).groupBy("side").applyInPandas(run, edges.select(*columns).schema)


def dominant(edges: DataFrame, weight: str = "w", least: float = 0.0, finish: int = FINISH, history: list | None = None) -> DataFrame:
    """eid, u, v, w (and side, if the edges have one: a matching for each) of the matched edges.

    Only edges heavier than least take part.  Rounds run on ever fewer active edges, and only
    vertices whose pointer lost its edge point anew.  history gets (round, active edges, vertices
    that point anew) of each round.
    """
    sided = "side" in edges.columns
    active = edges.where(F.col(weight) > least).select("eid", "u", "v", F.col(weight).alias("w"), (F.col("side") if sided else F.lit("w")).alias("side"))
    columns, done, points = ["eid", "u", "v", "w", "side"], [], {}
    for k in itertools.count():
        n = active.limit(finish + 1).count()
        if n <= finish:
            if history is not None:
                history.append((k, n, 0))
            done.append(_finish(active, columns))
            break
        if k == 0:
            active = checkpointed(active)  # read once by each pointer, the pairs and what retires them
        anew = 0
        for by in ("u", "v"):
            if k == 0:
                points[by] = checkpointed(pointers(active, by))
                anew += points[by].count() if history is not None else 0
            else:
                moved, old = checkpointed(frontier(active, points[by], by)), points[by]
                anew += moved.count() if history is not None else 0
                points[by] = checkpointed(repointed(active, old, by, moved))
                forget(old, moved)
        if history is not None:
            history.append((k, active.count(), anew))
        both = points["u"].select("side", "eid").intersect(points["v"].select("side", "eid"))
        new = checkpointed(active.join(both, ["side", "eid"], "left_semi").select(*columns))
        done.append(new)
        old, active = active, checkpointed(retire(active, new))
        forget(old)
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out if sided else out.drop("side")


def exact_places(u, v, w) -> np.ndarray:
    """Places of the edges of a maximum-weight matching, from arrays: shortest augmenting paths over the edges there are.

    Rows start at the price of their heaviest edge and take it where its column is free; every row left
    over then finds the cheapest path to a free column, or to a row that had best stay alone.  Memory
    grows with the edges; sums of weights on a binary grid are exact.
    """
    order = np.lexsort((-w, v, u))
    order = order[w[order] > 0]
    if not len(order):
        return order
    order = order[np.r_[True, (np.diff(u[order]) != 0) | (np.diff(v[order]) != 0)]]  # the heaviest of equal edges
    rows, cols = np.unique(u[order], return_inverse=True)[1], np.unique(v[order], return_inverse=True)[1]
    cuts = np.flatnonzero(np.r_[True, np.diff(rows) != 0])
    price_u = np.maximum.reduceat(w[order], cuts).tolist()
    start, row, col, gain = [*cuts.tolist(), len(order)], rows.tolist(), cols.tolist(), w[order].tolist()
    price_v, at_u, at_v, left = [0.0] * (max(col) + 1), [-1] * len(cuts), [-1] * (max(col) + 1), []
    for i in range(len(cuts)):
        for e in range(start[i], start[i + 1]):
            if gain[e] == price_u[i] and at_v[col[e]] < 0:
                at_u[i] = at_v[col[e]] = e
                break
        else:
            left.append(i)
    for root in left:
        far_u, far_v, via, seen, heap = {root: 0.0}, {}, {}, set(), []
        i, d, alone, least, j = root, 0.0, root, price_u[root], -1
        while True:
            for e in range(start[i], start[i + 1]):
                k = col[e]
                c = d + max(0.0, price_u[i] + price_v[k] - gain[e])
                if k not in seen and c < least and c < far_v.get(k, c + 1):
                    far_v[k], via[k] = c, e
                    heapq.heappush(heap, (c, k))
            while heap and heap[0][1] in seen:
                heapq.heappop(heap)
            if not heap or heap[0][0] >= least:
                break
            d, k = heapq.heappop(heap)
            seen.add(k)
            if at_v[k] < 0:
                least, j = d, k
                break
            i = row[at_v[k]]
            far_u[i] = d
            if d + price_u[i] < least:
                least, alone = d + price_u[i], i
        for i, d in far_u.items():
            price_u[i] -= least - d if d < least else 0.0
        for k in seen:
            price_v[k] += least - far_v[k] if far_v[k] < least else 0.0
        if j < 0 and alone != root:
            j, at_u[alone] = col[at_u[alone]], -1
        while j >= 0:
            e = via[j]
            i, at_v[j] = row[e], e
            at_u[i], e = e, at_u[i]
            j = col[e] if i != root else -1
    return order[[e for e in at_u if e >= 0]]


def exact(edges: list[tuple[int, int, float]]) -> tuple[float, list[tuple[int, int]]]:
    """Maximum-weight matching of a list of edges (u, v, w): its weight and pairs."""
    u, v, w = (np.array([e[k] for e in edges], kind) for k, kind in enumerate((np.int64, np.int64, float)))
    got = exact_places(u, v, w)
    return float(w[got].sum()), list(zip(u[got].tolist(), v[got].tolist(), strict=True))


def components(edges: DataFrame) -> DataFrame:
    """node, c: the smallest node of its component; vertex u is node 2u, vertex v is node 2v + 1.

    Every round takes the smallest label next door and then that label's own label, so the number
    of rounds grows with the logarithm of a path, and labels that many nodes have are dealt to several tasks.
    """
    from .skew import split_join

    ends = edges.where("u is not null and v is not null").select((2 * F.col("u")).alias("p"), (2 * F.col("v") + 1).alias("q")).distinct()
    both = checkpointed(ends.select(F.explode(F.array(F.struct(F.col("p").alias("node"), F.col("q").alias("to")), F.struct(F.col("q").alias("node"), F.col("p").alias("to")))).alias("x")).select("x.node", "x.to"))
    labels = checkpointed(both.groupBy("node").agg(F.min("to").alias("c")).select("node", F.least("node", "c").alias("c")))
    while True:
        near = both.join(labels.toDF("to", "m"), "to").groupBy("node").agg(F.min("m").alias("m"))
        low = checkpointed(labels.join(near, "node").select("node", F.least("c", "m").alias("c")))
        new = checkpointed(split_join(low, low.toDF("c", "root"), "c").select("node", F.col("root").alias("c")))
        moved = new.join(labels.toDF("node", "old"), "node").where("c <> old").limit(1).count()
        forget(labels, low)
        labels = new
        if not moved:
            forget(both)
            return labels


def exact_matching(edges: DataFrame, most: int | None = None) -> DataFrame:
    """c, u, v, w, of a maximum-weight matching, each connected component in a task of its own, whatever its size.

    Of equal edges the heaviest counts; a component of more than most vertices, if stated, is refused.
    Rows with a null end or weight are left out.
    """
    parts = components(edges)
    if most is not None:
        largest = parts.groupBy("c").agg(F.count("*").alias("n")).agg(F.max("n")).first()[0] or 0
        if largest > most:
            raise ValueError(f"a component has {largest} vertices, more than the {most} that are allowed")

    def run(p: pd.DataFrame) -> pd.DataFrame:
        return p.iloc[exact_places(*(p[c].to_numpy() for c in ("u", "v", "w")))]

    rows = edges.where("v is not null and w is not null").select(F.col("u").cast("long").alias("u"), F.col("v").cast("long").alias("v"), F.col("w").cast("double").alias("w"), (2 * F.col("u")).alias("node")).join(parts, "node")
    return rows.select("c", "u", "v", "w").groupBy("c").applyInPandas(run, "c long, u long, v long, w double")
