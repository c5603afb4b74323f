"""The square table: pairs of candidates that would conserve an edge, once each (e < f)."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..session import checkpointed
from ..sources.tables import degrees, symmetric
from .skew import split_join
from .sparsify import CELLS, COLUMNS, EXACT, ROWS, marked, normed, packed, strip

HELD = 1 << 25  # levels that a task works together, of some vertices of A by all of B; their pairs take twice that at most
PIECE = 1 << 18  # of them at a time


def costs(a: DataFrame, b: DataFrame, cand: DataFrame) -> dict[str, float]:
    """Rows that each plan would make, from sums of degrees; three numbers reach the driver."""
    da, db = degrees(a).select(F.col("id").alias("u"), F.col("degree").alias("da")), degrees(b).select(F.col("id").alias("v"), F.col("degree").alias("db"))
    lu, lv = cand.groupBy("u").agg(F.count("*").alias("lu")), cand.groupBy("v").agg(F.count("*").alias("lv"))
    both = cand.join(da, "u").join(db, "v").agg(F.sum(F.col("da") * F.col("db"))).first()[0]
    na = symmetric(a).toDF("u", "n").join(lu, "u").join(lu.toDF("n", "ln"), "n").agg(F.sum(F.col("lu") * F.col("ln"))).first()[0]
    nb = symmetric(b).toDF("v", "n").join(lv, "v").join(lv.toDF("n", "ln"), "n").agg(F.sum(F.col("lv") * F.col("ln"))).first()[0]
    return {"two_sided": both or 0, "via_a": na or 0, "via_b": nb or 0}


def squares(a: DataFrame, b: DataFrame, cand: DataFrame, plan: str = "auto") -> DataFrame:
    """e, f.  two_sided walks neighbours on both sides and looks the pair up; via_a (via_b) joins the candidates of
    neighbours in A (B) and looks the edge of the other graph up; hubs are dealt to several tasks.  All give the same
    rows; auto takes the cheapest."""
    if plan == "auto":
        plan = min(c := costs(a, b, cand), key=c.get)
    first, second = cand.select(F.col("eid").alias("e"), "u", "v"), cand.select(F.col("eid").alias("f"), F.col("u").alias("u2"), F.col("v").alias("v2"))
    na, nb = symmetric(a).toDF("u", "u2"), symmetric(b).toDF("v", "v2")
    if plan == "two_sided":
        met = first.join(na, "u").join(nb, "v").join(second, ["u2", "v2"])
    elif plan == "via_a":
        met = split_join(split_join(na, first, "u"), second, "u2").where("e < f").join(nb, ["v", "v2"])
    elif plan == "via_b":
        met = split_join(split_join(nb, first, "v"), second, "v2").where("e < f").join(na, ["u", "u2"])
    else:
        raise ValueError(f"no such plan: {plan}")
    return met.where("e < f").select("e", "f")


def row_degrees(pairs: DataFrame) -> DataFrame:
    """Squares of each candidate."""
    return pairs.select(F.explode(F.array("e", "f")).alias("eid")).groupBy("eid").agg(F.count("*").alias("squares"))


def stats(pairs: DataFrame, cand: DataFrame) -> DataFrame:
    """Candidates, directed non-zeros, and the most squares of one candidate."""
    n = cand.agg(F.count("*").alias("candidates"))
    return n.join(row_degrees(pairs).agg(F.coalesce(F.sum("squares"), F.lit(0)).alias("nonzeros"), F.coalesce(F.max("squares"), F.lit(0)).alias("most")))


class Kept:
    """Which of B's vertices a vertex of A keeps among its k most similar, for each k of sizes.

    A similarity and its place are one number, so that no two are equal and each k has one number as its bound.
    Beside known bounds similarities are worked in single precision, and again in double where they come near one.
    """

    def __init__(self, ids: np.ndarray, y: np.ndarray, sizes: list[int]):
        self.ids, self.sizes, self.y = ids, sizes, normed(y)
        self.step = int(np.clip(CELLS // max(1, len(ids)), 1, ROWS))
        self.wide = self.short = None

    def numbers(self, s: np.ndarray, place: np.ndarray) -> np.ndarray:
        """Similarities and places as numbers, in s."""
        s *= 1e6
        np.rint(s, out=s)
        s *= len(self.ids)
        s += len(self.ids) - 1 - place
        return s

    def bounds(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """The least number kept of each size, as (vectors, sizes), and all numbers."""
        n = len(self.ids)
        every = np.empty((len(x), n))
        if self.wide is None:
            self.wide = [np.ascontiguousarray(self.y[j : j + COLUMNS].T) for j in range(0, n, COLUMNS)]
        for j, part in zip(range(0, n, COLUMNS), self.wide, strict=True):
            every[:, j : j + COLUMNS] = self.numbers(x @ part, np.arange(j, j + part.shape[1]))
        if not np.isfinite(every).all():
            every[~np.isfinite(every)] = -np.inf
        cuts, best = np.full((len(x), len(self.sizes)), np.finfo(float).min), every
        for k in sorted({k for k in self.sizes if k < n}, reverse=True):  # each among the places of the one before
            best = np.partition(best, best.shape[1] - k, axis=1)[:, best.shape[1] - k :]
            cuts[:, [q for q, size in enumerate(self.sizes) if size == k]] = np.maximum(best[:, :1], np.finfo(float).min)
        return cuts, every

    def levels(self, x: np.ndarray, cuts: np.ndarray) -> np.ndarray:
        """In how many of the sizes each vertex of B is kept, as (places, vectors)."""
        n = len(self.ids)
        with np.errstate(over="ignore"):
            least = np.floor(cuts.T / max(1, n)) * 1e-6
            near = (x.shape[1] + 8) * 2.0**-24 + EXACT  # more than single precision and rounding move a similarity
            low, high = (least - near).astype(np.float32), (least + near).astype(np.float32)
        if self.short is None:
            self.short = self.y.astype(np.float32)
        own, step = np.ascontiguousarray(x.T, np.float32), max(1, PIECE // max(1, len(x)))
        out = np.zeros((n, len(x)), np.uint8)
        held, flag, sure = np.empty((step, len(x)), np.float32), np.empty((step, len(x)), bool), np.empty((step, len(x)), np.uint8)
        for j in range(0, n, step):
            to = out[j : j + step]
            s, f, sure = (z[: len(to)] for z in (held, flag, sure))
            np.matmul(self.short[j : j + step], own, out=s)
            sure[:] = 0
            for q in range(len(self.sizes)):
                to += np.greater_equal(s, low[q], out=f).view(np.uint8)
                sure += np.greater_equal(s, high[q], out=f).view(np.uint8)
            v, p = np.divmod(marked(np.not_equal(to, sure, out=f)), len(x))
            for a in range(0, len(v), CELLS // 64):
                r, c = p[a : a + CELLS // 64], v[a : a + CELLS // 64] + j
                exact = self.numbers(np.einsum("ij,ij->i", x[r], self.y[c]), c)
                out[c, r] = (exact[:, None] >= cuts[r]).sum(1)
        return out


def counted(a: DataFrame, b: DataFrame, ya: DataFrame, yb: DataFrame, truth: DataFrame, sizes: list[int]) -> DataFrame:
    """place, candidates, squares, recall where each vertex of A keeps its k most similar of B, for each k of sizes by its place.

    The same numbers as of sparsify.nearest(side="left"), squares() and score.candidate_recall(), but neither
    candidates nor squares are ever rows: the bounds of each vertex of A are found once, and by them a task tells
    which of B's vertices it and its neighbours keep, and runs over the edges of B.  B's vectors and edges go to every task.
    """
    spark = ya.sparkSession
    held = packed(yb, 1 + yb.count() // 2_048).select("ids", "vecs").collect()
    ids, y = strip([r.ids for r in held], [r.vecs for r in held]) if held else (np.empty(0, np.int64), np.empty((0, 0)))
    e = b.select("src", "dst").where("src is not null and dst is not null").toPandas()
    at = lambda x: np.minimum(np.searchsorted(ids, x), max(0, len(ids) - 1))
    i, j = (e[c].to_numpy(np.int64) for c in ("src", "dst"))
    known = (ids[at(i)] == i) & (ids[at(j)] == j) if len(ids) else np.zeros(len(i), bool)
    side = spark.sparkContext.broadcast((ids, y, at(i[known]).astype(np.int32), at(j[known]).astype(np.int32)))
    own = ya.where("id is not null and vec is not null").select(F.col("id").cast("long").alias("u"), F.col("vec").cast("array<double>").alias("vec"))
    right = truth.groupBy("u").agg(F.collect_list(F.col("v").cast("long")).alias("right"))
    tasks = 4 * spark.sparkContext.defaultParallelism

    def bound(batches):
        ids, y = side.value[:2]
        kept = Kept(ids, y, sizes) if len(ids) else None
        for p in batches if kept else ():
            for c in range(0, len(p), kept.step):
                some = p.iloc[c : c + kept.step]
                cuts, every = kept.bounds(normed(np.stack(some["vec"].to_numpy()).astype(float)))
                n = np.minimum((every > -np.inf).sum(1)[:, None], sizes)
                hits = np.zeros(n.shape, np.int64)
                for r, of in enumerate(some["right"]):
                    found = np.searchsorted(ids, [] if of is None else of)
                    for f, h in zip(found, () if of is None else of, strict=True):
                        if f < len(ids) and ids[f] == h:
                            hits[r] += every[r, f] >= cuts[r]
                yield pd.DataFrame({"u": some["u"].to_numpy(), "vec": some["vec"].to_numpy(), "cuts": list(cuts), "n": list(n), "hits": list(hits)})

    every = own.join(right, "u", "left").select("u", "vec", "right").repartition(tasks, "u")
    bounded = checkpointed(every.mapInPandas(bound, "u long, vec array<double>, cuts array<double>, n array<long>, hits array<long>"))

    def run(batches):
        ids, y, i, j = side.value
        kept = Kept(ids, y, sizes) if len(ids) else None
        least = [sum(other > k for other in sizes) for k in sizes]
        most = max(2, HELD // max(1, len(ids)))

        def work(rows):
            place, vecs, cuts, pairs = {}, [], [], []
            for own, others in rows:
                for z, vec, cut in (own, *others):
                    if z not in place:
                        place[z] = len(vecs)
                        vecs.append(vec)
                        cuts.append(cut)
                pairs += [(place[own[0]], place[z]) for z, _, _ in others]
            level, out = kept.levels(normed(np.stack(vecs).astype(float)), np.stack(cuts)), np.zeros(len(sizes), np.int64)
            one, two = (np.take(level, side, axis=1) for side in np.array(pairs).T)
            step = max(1, PIECE // len(pairs))
            for c in range(0, len(i), step):
                for x, z in ((i, j), (j, i)):
                    both = np.take(one, x[c : c + step], axis=0)
                    np.minimum(both, np.take(two, z[c : c + step], axis=0), out=both)
                    out += [np.count_nonzero(both > k) for k in least]
            return pd.DataFrame({"place": range(len(sizes)), "squares": out})

        rows, size = [], 0
        for p in batches if len(i) else ():
            for u, vec, cut, to, others, bounds in zip(*(p[c] for c in ("u", "vec", "cuts", "to", "others", "bounds")), strict=True):
                far = list(zip(to, others, bounds, strict=True))
                for c in range(0, len(far), most - 1):  # a hub's neighbours in pieces
                    some = far[c : c + most - 1]
                    if rows and size + 1 + len(some) > most:
                        yield work(rows)
                        rows, size = [], 0
                    rows.append(((u, vec, cut), some))
                    size += 1 + len(some)
        if rows:
            yield work(rows)

    other = bounded.select(F.col("u").alias("to"), F.col("vec").alias("other"), F.col("cuts").alias("bound"))
    next_to = a.select(F.col("src").alias("u"), F.col("dst").alias("to")).join(other, "to").groupBy("u").agg(*[F.collect_list(c).alias(n) for c, n in (("to", "to"), ("other", "others"), ("bound", "bounds"))])
    met = bounded.select("u", "vec", "cuts").join(next_to, "u").repartition(tasks, "u").mapInPandas(run, "place int, squares long")
    kept = bounded.select(F.posexplode(F.arrays_zip("n", "hits")).alias("place", "x")).groupBy("place").agg(F.sum("x.n").alias("candidates"), F.sum("x.hits").alias("hits"))
    places = spark.range(len(sizes)).select(F.col("id").cast("int").alias("place"))
    zero = lambda c: F.coalesce(c, F.lit(0)).cast("long").alias(c)
    whole = places.join(kept, "place", "left").join(met.groupBy("place").agg(F.sum("squares").alias("squares")), "place", "left").crossJoin(truth.agg(F.count("*").alias("n")))
    return whole.select("place", zero("candidates"), zero("squares"), F.try_divide(F.coalesce("hits", F.lit(0)), F.col("n")).alias("recall"))
