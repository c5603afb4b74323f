"""Candidate graphs: eid, u (vertex of A), v (vertex of B), w."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.columns import dyadic
from ..session import checkpointed, forget

BLOCK = 2_048  # vectors in a block of the exact comparison
STRIP, WIDE = 16_384, 131_072  # most vectors of a side of a tile; of B's side where only A's vertices choose
CELLS = 1 << 22  # similarities worked at a time
ROWS, COLUMNS = 256, 2_048  # of a piece of similarities that stays in the cache
GROUP = 32  # at most so many similarities are one by their largest, to bound the last place kept
EXACT = 2e-6  # more than what rounding moves two similarities
TILES = 16  # at least, where there are so many blocks
PACKED = "block int, ids binary, vecs binary"


def packed(y: DataFrame, n: int) -> DataFrame:
    """The vectors in n blocks, one row each: ids in ascending order, and their vectors end to end (single precision where that is exact)."""

    def pack(p: pd.DataFrame) -> pd.DataFrame:
        p = p.sort_values("id", kind="stable")
        x = np.stack(p["vec"].to_numpy()).astype(float)
        with np.errstate(over="ignore"):
            short = x.astype(np.float32)
        return pd.DataFrame({"block": p["block"].iloc[:1], "ids": [p["id"].to_numpy(np.int64).tobytes()], "vecs": [b"4" + short.tobytes() if (short == x).all() else b"8" + x.tobytes()]})

    rows = y.where("id is not null and vec is not null").select(F.col("id").cast("long").alias("id"), "vec", F.pmod(F.xxhash64(F.col("id").cast("long")), F.lit(n)).cast("int").alias("block"))
    return rows.groupBy("block").applyInPandas(pack, PACKED)


def similarities(a: np.ndarray, b: np.ndarray, metric: str) -> np.ndarray:
    if metric == "cosine":
        s = normed(a) @ normed(b).T
    else:
        s = -np.sqrt(np.maximum(0, (a * a).sum(1)[:, None] + (b * b).sum(1)[None] - 2 * a @ b.T))
    return np.round(s, 6) + 0.0


def top_places(s: np.ndarray, k: int) -> np.ndarray:
    """Marks the k largest of each row; of equal ones the first."""
    if k >= s.shape[1]:
        return np.ones(s.shape, bool)
    least = np.partition(s, s.shape[1] - k, axis=1)[:, s.shape[1] - k, None]
    more, equal = s > least, s == least
    return more | equal & (np.cumsum(equal, 1) <= k - more.sum(1, keepdims=True))


def strip(ids: list[bytes], vecs: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Ids in ascending order and vectors of several blocks."""
    own = [np.frombuffer(i, np.int64) for i in ids]
    x = [np.frombuffer(v, np.float32 if v[:1] == b"4" else np.float64, offset=1).astype(float).reshape(len(i), -1) for i, v in zip(own, vecs, strict=True)]
    at = np.argsort(np.concatenate(own), kind="stable")
    return np.concatenate(own)[at], np.concatenate(x)[at]


class Alike:
    """Ids of a strip by which vectors are equal: classes in the order of their smallest ids, and the ids of each in ascending order."""

    def __init__(self, ids: np.ndarray, x: np.ndarray):
        x = np.ascontiguousarray(x + 0.0)
        first, of = np.unique(x.view(f"V{x.itemsize * x.shape[1]}").ravel(), return_index=True, return_inverse=True)[1:]
        self.first, place = np.sort(first), np.argsort(np.argsort(first))
        of = place[of]
        self.ids, self.size = ids[np.argsort(of, kind="stable")], np.bincount(of, minlength=len(first))
        self.start = np.cumsum(self.size) - self.size

    def members(self, classes: np.ndarray, most: int | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Ids of the given classes, of each the first ones only if so stated, and the place of each id's class in classes."""
        at, inside = runs(self.size[classes] if most is None else np.minimum(self.size[classes], most))
        return at, self.ids[self.start[classes][at] + inside]


def runs(n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The run, and the place in it, of each item of runs of n items."""
    at = np.repeat(np.arange(len(n)), n)
    return at, np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n)


def _spread(own: Alike, far: Alike, k: int, other_than_self: bool, key: np.ndarray, other: np.ndarray, sim: np.ndarray):
    """From the best classes of each class to the k best ids of each id: key, other, sim."""
    m = k + other_than_self  # one place more, as an id may find itself
    by = np.argsort(key, kind="stable")
    key, other, sim = key[by], other[by], sim[by]
    keys, cuts = np.unique(key, return_index=True)
    cuts, step = np.append(cuts, len(key)), max(1, CELLS // (m * m))
    for i in range(0, len(keys), step):
        some, part = keys[i : i + step], slice(cuts[i], cuts[min(i + step, len(keys))])
        at, ids = far.members(other[part], m)
        q, s = key[part][at], sim[part][at]
        best = np.lexsort((ids, -s, q))
        q, ids, s = q[best], ids[best], s[best]
        best = np.arange(len(q)) - np.searchsorted(q, q) < m
        q, ids, s = q[best], ids[best], s[best]
        start = np.searchsorted(q, some)
        n = np.searchsorted(q, some, "right") - start
        at, who = own.members(some)
        for j in range(0, len(who), max(1, CELLS // m)):
            c, w = at[j : j + max(1, CELLS // m)], who[j : j + max(1, CELLS // m)]
            run, rank = runs(n[c])
            place = start[c][run] + rank
            u, v, t = w[run], ids[place], s[place]
            if other_than_self:
                itself, found = u == v, np.full(len(c), m)
                found[run[itself]] = rank[itself]
                keep = ~itself & (rank - (rank > found[run]) < k)
                u, v, t = u[keep], v[keep], t[keep]
            yield u, v, t


def normed(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-300)


def marked(flags: np.ndarray) -> np.ndarray:
    """np.flatnonzero() where few are marked: eight are looked at as one."""
    flat = np.ascontiguousarray(flags).ravel()
    whole = len(flat) // 8 * 8
    near = (8 * np.flatnonzero(flat[:whole].view(np.uint64))[:, None] + np.arange(8)).ravel()
    return np.concatenate([near[flat[near]], whole + np.flatnonzero(flat[whole:])])


class Best:
    """The k largest of each of n keys, from similarities that come in pieces, of equal ones those of the first others.

    A piece is read twice: for the largest of groups, whose k-th is a bound from below of the last place, and for
    what reaches that bound.  Only this little is rounded and put in order.
    """

    def __init__(self, n: int, k: int):
        self.k, self.most, self.held, self.size = k, CELLS // 4 + 4 * k * n, [], 0
        self.tops = np.full((k, n), -np.inf)  # the first row is the least

    def offer(self, s: np.ndarray, key: int, other: int, axis: int) -> None:
        """s has the keys from place key along axis, and the others from place other along the other one."""
        k, n = self.k, s.shape[1 - axis]
        g = max(1, min(GROUP, n // (2 * k)))
        whole = n // g * g
        groups = s[:, :whole].reshape(len(s), g, -1).max(1).T if axis == 0 else s[:whole].reshape(g, whole // g, -1).max(0)
        tops = self.tops[:, key : key + s.shape[axis]]
        new = np.flatnonzero(groups.max(0) > tops[0])
        if len(new):
            both = np.concatenate([tops[:, new], groups[:, new]])
            tops[:, new] = np.partition(both, len(both) - k, axis=0)[-k:]
        least = tops[0] - EXACT
        r, c = np.divmod(marked(s >= (least[:, None] if axis == 0 else least)), s.shape[1])
        own, far = (r, c) if axis == 0 else (c, r)
        self.held.append((own + key, far + other, s[r, c]))
        self.size += len(r)
        if self.size > self.most:
            self.held = [self.found(False)]
            self.size = len(self.held[0][0])
            self.most = max(self.most, 2 * self.size)

    def found(self, rounded: bool = True) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Places of keys and others, and similarities, which are as they came where more may follow."""
        key, other, sim = (np.concatenate(z) for z in zip(*self.held, strict=True)) if self.held else (np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0))
        ok = np.flatnonzero((sim >= self.tops[0, key] - EXACT) & (sim > -np.inf))
        key, other, sim = key[ok], other[ok], sim[ok]
        as_is, sim = sim, np.round(sim, 6) + 0.0
        by = np.lexsort((other, -sim, key))
        by = by[np.arange(len(by)) - np.searchsorted(key[by], key[by]) < self.k]
        return key[by], other[by], (sim if rounded else as_is)[by]


def _searched(u: np.ndarray, x: np.ndarray, v: np.ndarray, y: np.ndarray, k: int, other_than_self: bool, side: str):
    """_tile() of normed vectors by bounds: places of keys and others, similarity, and whether the key is of B."""
    at, to = np.searchsorted(v, u), np.searchsorted(v, u, "right")
    wide = [np.ascontiguousarray(y[j : j + COLUMNS].T) for j in range(0, len(v), COLUMNS)]
    columns, held = Best(len(v), k) if side != "left" else None, np.empty((ROWS, COLUMNS))
    for i in range(0, len(u), ROWS):
        own = x[i : i + ROWS]
        rows = Best(len(own), k) if side != "right" else None
        for j, part in enumerate(wide):
            s = np.matmul(own, part, out=held if (len(own), part.shape[1]) == held.shape else None)
            if other_than_self:
                for r in np.flatnonzero((to[i : i + ROWS] > j * COLUMNS) & (at[i : i + ROWS] < j * COLUMNS + s.shape[1])):
                    s[r, max(0, at[i + r] - j * COLUMNS) : to[i + r] - j * COLUMNS] = -np.inf
            if rows is not None:
                rows.offer(s, 0, j * COLUMNS, 0)
            if columns is not None:
                columns.offer(s, j * COLUMNS, i, 1)
        if rows is not None:
            key, other, sim = rows.found()
            yield key + i, other, sim, False
    if columns is not None:
        yield *columns.found(), True


def _tile(a: tuple, b: tuple, k: int, metric: str, other_than_self: bool, side: str):
    """The best k of each row and column of the product of two strips: key, other, sim, and whether key is of B.

    Where many vectors are equal and few places are kept, each distinct vector is compared once: the best
    ids are among the first ones of the best classes, in the order of similarity and smallest id.
    """
    (u, x), (v, y) = a, b
    if 0 < 10 * k <= min(len(u), len(v)) and x.shape[1] and (np.diff(u) > 0).all() and (np.diff(v) > 0).all():
        one, two = Alike(u, x), Alike(v, y)
        if 2 * len(one.first) * len(two.first) <= len(u) * len(v):
            for found in _tile((np.arange(len(one.first)), x[one.first]), (np.arange(len(two.first)), y[two.first]), k + other_than_self, metric, False, side):
                key, other, sim, right = (found.column(c).to_numpy(zero_copy_only=False) for c in range(4))
                own, far = (two, one) if right[:1].any() else (one, two)
                for p, q, t in _spread(own, far, k, other_than_self, key, other, sim):
                    yield pa.RecordBatch.from_arrays([pa.array(p), pa.array(q), pa.array(t), pa.array(np.full(len(p), own is two))], ["key", "other", "sim", "right"])
            return
    if metric == "cosine" and 0 < 16 * k <= (len(v) if side == "left" else len(u) if side == "right" else min(len(u), len(v))):
        one, two = normed(x), normed(y)
        if np.isfinite(one).all() and np.isfinite(two).all():
            for key, other, sim, right in _searched(u, one, v, two, k, other_than_self, side):
                own, far = (v, u) if right else (u, v)
                yield pa.RecordBatch.from_arrays([pa.array(own[key]), pa.array(far[other]), pa.array(sim), pa.array(np.full(len(key), right))], ["key", "other", "sim", "right"])
            return
    held, held_ids = np.empty((0, len(v))), np.empty((0, len(v)), np.int64)  # best of the columns so far, by ascending id
    step = max(1, CELLS // max(1, len(v)))

    def rows(key, other, sim, right):
        ok = np.isfinite(sim)
        return pa.RecordBatch.from_arrays([pa.array(key[ok]), pa.array(other[ok]), pa.array(sim[ok]), pa.array(np.full(int(ok.sum()), right))], ["key", "other", "sim", "right"])

    for i in range(0, len(u), step):
        own = u[i : i + step]
        s = similarities(x[i : i + step], y, metric)
        if other_than_self:
            s[own[:, None] == v[None]] = -np.inf
        if side != "right":
            r, c = np.nonzero(top_places(s, k))
            yield rows(own[r], v[c], s[r, c], False)
        if side != "left":
            every = np.concatenate([held, s])
            c, r = np.nonzero(top_places(every.T, k))  # as many places of each column, in order
            c, r = (z.reshape(len(v), -1).T for z in (c, r))
            before = len(held)
            held, held_ids = every[r, c], np.where(r < before, held_ids[np.minimum(r, before - 1), c] if before else 0, own[np.maximum(r - before, 0)])
    if side != "left" and len(held):
        yield rows(np.tile(v, len(held)), held_ids.ravel(), held.ravel(), True)


def _kernel(*how):
    """The tiles of one task, whose blocks come one after the other."""

    def run(batches):
        tile, sides = None, {}

        def close():
            if len(sides) == 2:
                yield from _tile(strip(*sides["a"]), strip(*sides["b"]), *how)

        for batch in batches:
            for t, name, ids, vecs in zip(*(batch.column(c).to_pylist() for c in ("tile", "name", "ids", "vecs")), strict=True):
                if t != tile:
                    yield from close()
                    tile, sides = t, {}
                one = sides.setdefault(name, ([], []))
                one[0].append(ids)
                one[1].append(vecs)
        yield from close()

    return run


def _tiled(ya: DataFrame, yb: DataFrame, k: int, side: str, metric: str, other_than_self: bool, block: int) -> DataFrame:
    """nearest() by tiles: each block goes to as many tasks as the other side has strips, and only a tile's best k meet."""
    size_a, size_b = ya.count(), yb.count()
    na, nb = max(1, math.ceil(size_a / block)), max(1, math.ceil(size_b / block))
    if side == "left":
        tb = max(1, math.ceil(size_b / WIDE))
        ta = min(na, max(math.ceil(size_a / STRIP), math.ceil(TILES / tb)))
    else:
        ta, tb = (min(n, max(math.ceil(size / STRIP), math.isqrt(TILES))) for n, size in ((na, size_a), (nb, size_b)))

    def dealt(y: DataFrame, name: str, n: int, tile) -> DataFrame:
        return packed(y, n).select(F.explode(tile).alias("tile"), F.lit(name).alias("name"), "ids", "vecs")

    own_a, own_b = F.pmod("block", F.lit(ta)), F.pmod("block", F.lit(tb))
    a = dealt(ya, "a", na, F.transform(F.sequence(F.lit(0), F.lit(tb - 1)), lambda t: own_a * tb + t))
    b = dealt(yb, "b", nb, F.transform(F.sequence(F.lit(0), F.lit(ta - 1)), lambda t: t * tb + own_b))
    met = a.unionByName(b).repartitionByRange(ta * tb, "tile").sortWithinPartitions("tile", "name")
    found = met.mapInArrow(_kernel(k, metric, other_than_self, side), "key long, other long, sim double, right boolean")
    pair = (F.when(F.col("right"), F.col("other")).otherwise(F.col("key")).alias("u"), F.when(F.col("right"), F.col("key")).otherwise(F.col("other")).alias("v"), "sim")
    if not (side == "left" and (tb == 1 or k >= size_b)):  # else a task has seen all of B, or nothing goes
        rank = F.row_number().over(W.partitionBy("right", "key").orderBy(F.desc("sim"), "other"))
        found = found.withColumn("r", rank).where(f"r <= {k}").drop("r")
    if side == "mutual":
        return found.select(*pair).groupBy("u", "v").agg(F.first("sim").alias("sim"), F.count("*").alias("n")).where("n = 2").drop("n")
    return found.select(*pair).distinct() if side == "union" else found.select(*pair)


def nearest(ya: DataFrame, yb: DataFrame, k: int, side: str = "union", metric: str = "cosine", plan: str = "exact_blocked", other_than_self: bool = False, block: int = BLOCK, tables: int = 16, bits: int = 6) -> DataFrame:
    """u, v, sim: the k most similar of each vertex of one side, both, or either; ties by id.

    exact_blocked: vectors of both sides in blocks by a hash of the id, blocks in strips, and each pair of
    strips one task that keeps the best k of each row and column; only those meet in the windows.
    lsh: only pairs that agree on the signs of random projections in some table are compared.
    Rows with a null id or vector are left out.
    """
    if plan == "lsh":
        return best(_lsh(ya, yb, tables, bits, other_than_self, metric), k, side)
    return _tiled(ya, yb, k, side, metric, other_than_self, block)


def best(pairs: DataFrame, k: int, side: str = "union") -> DataFrame:
    """Of u, v, sim the k best of each vertex; a filter on the rank, so that Spark limits each task first."""
    by_u = pairs.withColumn("r", F.row_number().over(W.partitionBy("u").orderBy(F.desc("sim"), "v"))).where(f"r <= {k}").drop("r")
    by_v = pairs.withColumn("r", F.row_number().over(W.partitionBy("v").orderBy(F.desc("sim"), "u"))).where(f"r <= {k}").drop("r")
    if side == "left":
        return by_u
    if side == "right":
        return by_v
    return by_u.intersect(by_v) if side == "mutual" else by_u.union(by_v).distinct()


def _lsh(ya: DataFrame, yb: DataFrame, tables: int, bits: int, other_than_self: bool, metric: str) -> DataFrame:
    dim = len(ya.select("vec").first().vec)
    planes = np.random.default_rng(5).normal(size=(tables * bits, dim))

    @F.pandas_udf("array<long>")
    def keys(v: pd.Series) -> pd.Series:
        x = np.stack(v.to_numpy()) @ planes.T > 0
        return pd.Series(list((x.reshape(len(x), tables, bits) << np.arange(bits)).sum(2)))

    def sided(y: DataFrame, name: str) -> DataFrame:
        return y.select(F.col("id").alias(name), F.posexplode(keys("vec")).alias("t", "key"))

    met = sided(ya, "u").join(sided(yb, "v"), ["t", "key"]).select("u", "v").distinct()
    if other_than_self:
        met = met.where("u <> v")
    from ..functions.columns import cosine, dot

    full = met.join(ya.select(F.col("id").alias("u"), F.col("vec").alias("a")), "u").join(yb.select(F.col("id").alias("v"), F.col("vec").alias("b")), "v")
    sim = cosine(F.col("a"), F.col("b")) if metric == "cosine" else -F.sqrt(F.greatest(F.lit(0.0), dot(F.col("a"), F.col("a")) + dot(F.col("b"), F.col("b")) - 2 * dot(F.col("a"), F.col("b"))))
    return full.select("u", "v", F.round(sim, 6).alias("sim"))


def finalise(pairs: DataFrame, n_b: int, weight=None) -> DataFrame:
    """Candidates with ids by arithmetic (no global sort): eid = u * n_b + v.  Null and NaN weights go."""
    w = dyadic((F.col("sim") + 1) / 2) if weight is None else weight
    return pairs.select((F.col("u") * n_b + F.col("v")).alias("eid"), "u", "v", w.alias("w")).where("w is not null and not isnan(w)")


def kept_of(density: float, n_b: int) -> int:
    """How many of B's vertices a share of them is."""
    return max(1, math.ceil(density * n_b))


def by_density(ya: DataFrame, yb: DataFrame, density: float, per_vertex: bool = True) -> DataFrame:
    """A share of the complete candidate graph: of each vertex of A, or the best over all (ties by ids)."""
    n_b = yb.count()
    k = kept_of(density, n_b)
    if per_vertex:
        return nearest(ya, yb, k, side="left")
    # the best of all pairs are among the best n of each vertex, for a growing n
    want = max(1, math.ceil(density * n_b * ya.count()))
    while True:
        found = checkpointed(nearest(ya, yb, k, side="left"))
        cut = found.orderBy(F.desc("sim"), "u", "v").limit(want).agg(F.min("sim")).first()[0]
        last = found.groupBy("u").agg(F.min("sim").alias("least"), F.count("*").alias("n")).where(f"n = {k} and {k} < {n_b}").agg(F.max("least")).first()[0]
        if last is None or cut is None or last < cut:
            return found.orderBy(F.desc("sim"), "u", "v").limit(want)
        forget(found)
        k = min(2 * k, n_b)


def complete(ya: DataFrame, yb: DataFrame, most: int | None = 5_000_000) -> DataFrame:
    """All pairs, as a baseline, in no order and without a shuffle of pairs; refused beyond a stated number, if any."""
    n = ya.count() * yb.count()
    if most is not None and n > most:
        raise ValueError(f"{n} pairs are more than the {most} that are allowed")
    return nearest(ya, yb, max(ya.count(), yb.count()), side="left")


def from_prior(pairs: DataFrame, weight: float = 1.0) -> DataFrame:
    """Candidates that are known beforehand."""
    return pairs.select(F.col("u").cast("long").alias("u"), F.col("v").cast("long").alias("v"), F.lit(float(weight)).alias("sim")).distinct()


def weighed_by_name(pairs: DataFrame, names_a: DataFrame, names_b: DataFrame) -> DataFrame:
    """Known pairs (u, v) with a prior weight from the ends' names (id, name): 1 less the edits a letter; 1 for two empty
    names, 0 where a name is null or missing."""
    both = pairs.select("u", "v").distinct().join(names_a.toDF("u", "a"), "u", "left").join(names_b.toDF("v", "b"), "v", "left")
    longest = F.greatest(F.length("a"), F.length("b"))
    alike = F.when(longest > 0, 1 - F.levenshtein("a", "b") / longest).when(longest == 0, 1.0).otherwise(0.0)
    return both.select("u", "v", F.when(F.col("a").isNull() | F.col("b").isNull(), 0.0).otherwise(alike).alias("sim"))


def merged(a: DataFrame, b: DataFrame) -> DataFrame:
    """Candidates of either, with the better weight."""
    return a.select("u", "v", "sim").union(b.select("u", "v", "sim")).groupBy("u", "v").agg(F.max("sim").alias("sim"))


def density(candidates: DataFrame, n_a: int, n_b: int) -> DataFrame:
    return candidates.agg((F.count("*") / (n_a * n_b)).alias("density"))
