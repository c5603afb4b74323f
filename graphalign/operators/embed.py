"""Node embeddings and the rotation that brings two of them together."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import unit_vector
from ..session import checkpointed, fits_broadcast, forget
from ..sources.tables import degrees, symmetric
from .sparsify import nearest

DENSE = 2_048  # most vertices of the dense factorisation, which is one task; of more, the same matrix is worked by blocks
SOURCES, EXPANDED = 256, 1 << 22  # vertices whose walks are one row of blocks, and steps of walks worked at a time
BASIS = 4, 20  # of the eigenvectors of blocks, in widths of a step: vectors kept at a restart, and vectors at most
LANDMARKS = 2_000  # most vertices of each side that the first rotation is fitted on
HOPS, CLASSES = 4, 12  # of propagated features: steps of a walk, classes of degrees


def degree_profile(edges: DataFrame, vertices: DataFrame) -> DataFrame:
    """id, degree, mean and largest degree of the neighbours, triangles."""
    d = degrees(edges)
    nbr = symmetric(edges).join(d.toDF("n", "dn"), "n").groupBy("x").agg(F.round(F.avg("dn"), 6).alias("mean_nbr"), F.max("dn").alias("max_nbr")).withColumnRenamed("x", "id")
    out = vertices.join(d, "id", "left").join(nbr, "id", "left").join(triangles(edges), "id", "left")
    return out.select("id", *[F.coalesce(c, F.lit(0)).alias(c) for c in ("degree", "mean_nbr", "max_nbr", "triangles")])


def triangles(edges: DataFrame) -> DataFrame:
    """id, triangles.  Edges point to the end of larger degree, so that a hub opens no more wedges than the root of the edges."""
    d = degrees(edges)
    e = edges.join(d.toDF("src", "ds"), "src").join(d.toDF("dst", "dd"), "dst")
    up = F.struct("ds", "src") < F.struct("dd", "dst")
    e = e.select(F.when(up, F.col("src")).otherwise(F.col("dst")).alias("a"), F.when(up, F.col("dst")).otherwise(F.col("src")).alias("b"))
    wedge = e.toDF("a", "b").join(e.toDF("a", "c"), "a").where("b <> c")
    t = wedge.join(e.toDF("b", "c"), ["b", "c"], "left_semi")
    return t.select(F.explode(F.array("a", "b", "c")).alias("id")).groupBy("id").agg(F.count("*").alias("triangles"))


def walk_step(edges: DataFrame, walks: DataFrame | None = None) -> DataFrame:
    """x, y, p: chance that a random walk goes from x to y in one step more than in walks."""
    d = degrees(edges)
    one = symmetric(edges).join(d.toDF("x", "d"), "x").select("x", F.col("n").alias("y"), (1.0 / F.col("d")).alias("p"))
    if walks is None:
        return one
    return walks.toDF("x", "m", "p1").join(one.toDF("m", "y", "p2"), "m").groupBy("x", "y").agg(F.sum(F.col("p1") * F.col("p2")).alias("p"))


def proximity(edges: DataFrame, vertices: DataFrame, dim: int = 32, window: int = 5, method: str = "walk_factor", rounds: int = 8, seed: int = 42) -> DataFrame:
    """id, vec.

    walk_factor: factors of the logarithm of co-visits within a window, any size: dense in one task up to DENSE
    vertices, and beyond by blocks of the same matrix, whose factors agree but for signs and rounding;
    subspace_iter: a smooth space by block power iteration over the edges, beside the propagated features, any size;
    propagated: degree classes seen by walks, any size; structural: the degree profile.
    """
    if method == "structural":
        p = degree_profile(edges, vertices)
        return p.select("id", F.array(*[F.log1p(F.col(c).cast("double")) for c in p.columns[1:]]).alias("vec"))
    if method == "propagated":
        return propagated(edges, vertices)
    if method == "subspace_iter":
        return _subspace(edges, vertices, dim, rounds, seed)
    if not fits_broadcast(vertices, DENSE):
        return _walk_blocks(edges, vertices, dim, window, seed)
    return _walk_dense(edges, vertices, dim, window)


def propagated(edges: DataFrame, vertices: DataFrame, hops: int = HOPS, classes: int = CLASSES) -> DataFrame:
    """id, vec: the chance that a walk of 0 to hops steps ends in a vertex of each class of degrees, in units of its spread.

    A class is a hat over the logarithm of the degree.  The vectors depend on the graph alone,
    not on the vertices' names, so those of two graphs are in one space without a rotation.
    """
    cols = [f"c{k}" for k in range(classes)]
    d = degrees(edges)
    log_d = F.log2(F.coalesce(F.col("degree"), F.lit(0)) + 1.0)
    y = checkpointed(vertices.join(d, "id", "left").select("id", *[F.greatest(F.lit(0.0), 1 - F.abs(log_d - k)).alias(c) for k, c in enumerate(cols)]))
    links, hop = checkpointed(symmetric(edges)), [y.toDF("id", *[f"h0_{c}" for c in cols])]
    now = y
    for t in range(1, hops + 1):
        # every vertex has been counted by its ends before the shuffle, so a hub is one row a task
        now = checkpointed(links.join(now.withColumnRenamed("id", "n"), "n").groupBy(F.col("x").alias("id")).agg(*[F.avg(c).alias(c) for c in cols]))
        hop.append(now.toDF("id", *[f"h{t}_{c}" for c in cols]))
    every = hop[0]
    for h in hop[1:]:
        every = every.join(h, "id", "left")
    names = every.columns[1:]
    every = checkpointed(every.select("id", *[F.coalesce(c, F.lit(0.0)).alias(c) for c in names]))
    row = every.agg(*[F.avg(c).alias(f"m_{c}") for c in names], *[F.stddev_pop(c).alias(f"s_{c}") for c in names]).first()
    unit = lambda c: (F.col(c) - F.lit(row[f"m_{c}"])) / F.lit(row[f"s_{c}"]) if row[f"s_{c}"] and row[f"s_{c}"] > 1e-12 else F.lit(0.0)
    return every.select("id", F.array(*[unit(c) for c in names]).alias("vec"))


def _logs(total: np.ndarray, deg: np.ndarray, window: int) -> np.ndarray:
    """What is factorised: the logarithm of co-visits over chance, from sums of walks (rows: where they end)."""
    return np.log(np.maximum(deg.sum() / window * total / deg[:, None], 1))


def _unit(y: np.ndarray) -> np.ndarray:
    norm = np.linalg.norm(y, axis=1, keepdims=True)
    return y / np.where(norm > 0, norm, 1)


def _walk_dense(edges: DataFrame, vertices: DataFrame, dim: int, window: int) -> DataFrame:
    def run(v: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        ids = np.sort(v["id"].to_numpy(np.int64))
        n = len(ids)
        a = np.zeros((n, n))
        i, j = np.searchsorted(ids, e["src"].to_numpy(np.int64)), np.searchsorted(ids, e["dst"].to_numpy(np.int64))
        a[i, j] = a[j, i] = 1
        deg = np.maximum(a.sum(1), 1)
        step, power, total = a / deg[:, None], np.eye(n), np.zeros((n, n))
        for _ in range(window):
            power = power @ step
            total += power
        m = _logs(total.T, deg, window)
        w, x = np.linalg.eigh((m + m.T) / 2)
        top = np.argsort(-np.abs(w), kind="stable")[:dim]
        return pd.DataFrame({"id": ids, "vec": _unit(x[:, top] * np.sqrt(np.abs(w[top]))).tolist()})

    one = lambda df: df.withColumn("k", F.lit(0)).groupBy("k")
    return checkpointed(one(vertices.select(F.col("id").cast("long").alias("id"))).cogroup(one(edges.select("src", "dst"))).applyInPandas(run, "id long, vec array<double>"))


def _co_visits(sources: np.ndarray, start: np.ndarray, nbr: np.ndarray, window: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Source (its place in sources), vertex and value of what _logs() has above zero, from the walks that leave the sources."""
    n, deg = len(start) - 1, np.maximum(np.diff(start), 1)
    key, val, held = np.arange(len(sources)) * n + sources, 1.0 / deg[sources], []
    for _ in range(window):
        at = key % n
        size = np.diff(start)[at]
        if size.sum() > EXPANDED and len(sources) > 1:
            half = len(sources) // 2
            a, b = _co_visits(sources[:half], start, nbr, window), _co_visits(sources[half:], start, nbr, window)
            return np.concatenate([a[0], b[0] + half]), np.concatenate([a[1], b[1]]), np.concatenate([a[2], b[2]])
        along = nbr[np.arange(size.sum()) + np.repeat(start[at] - np.cumsum(size) + size, size)]
        key, place = np.unique(np.repeat(key - at, size) + along, return_inverse=True)
        val = np.bincount(place, np.repeat(val, size), len(key)) / deg[key % n]
        held.append((key, val))
    key, place = np.unique(np.concatenate([k for k, _ in held]), return_inverse=True)
    val = deg.sum() / window * np.bincount(place, np.concatenate([x for _, x in held]), len(key))
    key, val = key[val > 1], val[val > 1]
    return key // n, key % n, np.log(val)


def _walk_blocks(edges: DataFrame, vertices: DataFrame, dim: int, window: int, seed: int) -> DataFrame:
    """_walk_dense() for any number of vertices: the rows of the matrix that are not zero, made and kept in blocks, and its eigenvectors.

    The graph, and a basis of BASIS[1] times dim + 8 vectors at most, are on the driver.
    """
    spark = edges.sparkSession
    ids = np.sort(vertices.select(F.col("id").cast("long").alias("id")).toPandas()["id"].to_numpy(np.int64))
    e, n = edges.select("src", "dst").toPandas(), len(ids)
    i, j = (np.searchsorted(ids, e[c].to_numpy(np.int64)) for c in ("src", "dst"))
    both = np.unique(np.r_[i * n + j, j * n + i])
    graph = spark.sparkContext.broadcast((np.searchsorted(both // n, np.arange(n + 1)), both % n))

    def make(batches):
        start, nbr = graph.value
        for p in batches:
            for b in p["id"]:
                own = np.arange(b * SOURCES, min(n, (b + 1) * SOURCES))
                row, col, val = _co_visits(own, start, nbr, window)
                cut = np.searchsorted(row, np.arange(len(own) + 1))
                yield pd.DataFrame({"block": [b], "cut": [cut.astype(np.int64).tobytes()], "col": [col.astype(np.int64).tobytes()], "val": [val.tobytes()]})

    blocks = -(-n // SOURCES)
    rows = checkpointed(spark.range(0, blocks, 1, min(blocks, 4 * spark.sparkContext.defaultParallelism)).mapInPandas(make, "block long, cut binary, col binary, val binary"))

    def product(y: np.ndarray) -> np.ndarray:
        held, out = spark.sparkContext.broadcast(y), np.zeros_like(y)

        def run(batches):
            y = held.value
            for p in batches:
                for b, cut, col, val in zip(p["block"], p["cut"], p["col"], p["val"], strict=True):
                    cut, col, val = np.frombuffer(cut, np.int64), np.frombuffer(col, np.int64), np.frombuffer(val)
                    z = np.stack([val[a:c] @ y[col[a:c]] for a, c in zip(cut[:-1], cut[1:], strict=True)])
                    yield pd.DataFrame({"block": [b], "z": [z.tobytes()]})

        for r in rows.mapInPandas(run, "block long, z binary").collect():
            out[r.block * SOURCES : (r.block + 1) * SOURCES] = np.frombuffer(r.z).reshape(-1, y.shape[1])
        held.destroy()
        return out

    w, x = top_eigen(product, n, dim, seed)
    x = product(x) / np.where(w != 0, w, 1)  # vertices without a walk get zero, not what rounding leaves
    forget(rows)
    graph.destroy()
    return checkpointed(spark.createDataFrame(pd.DataFrame({"id": ids, "vec": _unit(x * np.sqrt(np.abs(w))).tolist()}), "id long, vec array<double>"))


def top_eigen(product, n: int, dim: int, seed: int = 42, accuracy: float = 1e-6) -> tuple[np.ndarray, np.ndarray]:
    """The dim eigenvalues of largest size of a symmetric matrix, and their vectors, from its products with a few vectors at a time.

    Block Lanczos steps with full orthogonalisation, restarted from the best vectors so far, until the
    error of every pair is below accuracy times its value.
    """
    width = min(n, dim + 8)
    keep, most = (min(n, k * width) for k in BASIS)
    v, t, size = np.empty((n, most)), np.zeros((most, most)), width
    v[:, :width] = np.linalg.qr(np.random.default_rng(seed).normal(size=(n, width)))[0]
    new = slice(0, width)
    while True:
        own = v[:, :size]
        z = product(np.ascontiguousarray(v[:, new]))
        t[:size, new] = own.T @ z
        t[new, :size] = t[:size, new].T
        w, s = np.linalg.eigh((t[:size, :size] + t[:size, :size].T) / 2)
        best = np.argsort(-np.abs(w), kind="stable")
        for _ in range(2):
            z -= own @ (own.T @ z)
        z, r = np.linalg.qr(z)
        top = best[:dim]
        error = np.linalg.norm(r @ s[new][:, top], axis=0)
        size_of = np.abs(w[top])
        if size == n or (error <= accuracy * np.maximum(size_of, 1e-3 * size_of[0]) + 1e-300).all():
            return w[top], own @ s[:, top]
        if size + width > most and most < n:
            size = keep
            v[:, :size] = own @ s[:, best[:keep]]
            t[:] = 0
            t[range(size), range(size)] = w[best[:keep]]
        z = z[:, : n - size]
        for _ in range(2):  # directions that were lost to rounding are drawn apart again
            z = np.linalg.qr(z - v[:, :size] @ (v[:, :size].T @ z))[0]
        new = slice(size, size + z.shape[1])
        v[:, new], size = z, size + z.shape[1]


def _subspace(edges: DataFrame, vertices: DataFrame, dim: int, rounds: int, seed: int) -> DataFrame:
    """A smooth space over the normalised adjacency, from projections of the propagated features.

    A round sums up neighbours and scales by a triangular factor of the Gram matrix.  The start
    and both steps know nothing of the vertices' names, so two copies of a graph get equal vectors.
    """
    f = checkpointed(propagated(edges, vertices))
    width = len(f.first().vec) if not f.isEmpty() else 1
    y = checkpointed(times(f, np.random.default_rng(seed).normal(size=(width, dim)) / np.sqrt(width)))
    links, d = checkpointed(symmetric(edges)), degrees(edges)
    root = checkpointed(vertices.join(d, "id", "left").select("id", F.sqrt(F.coalesce("degree", F.lit(1)).cast("double")).alias("r")))
    for _ in range(rounds):
        cols = [F.col("vec")[k] / F.col("r") for k in range(dim)]
        moved = links.join(y.join(root, "id").select(F.col("id").alias("n"), *[c.alias(f"s{k}") for k, c in enumerate(cols)]), "n").groupBy(F.col("x").alias("id")).agg(*[F.sum(f"s{k}").alias(f"s{k}") for k in range(dim)])
        mixed = y.join(root, "id").join(moved, "id", "left").select("id", F.array(*[0.5 * F.col("vec")[k] + 0.5 * F.coalesce(F.col(f"s{k}"), F.lit(0.0)) / F.col("r") for k in range(dim)]).alias("vec"))
        after = checkpointed(mixed)
        forget(y)
        g = gram(after)
        y = checkpointed(times(after, np.linalg.inv(np.linalg.cholesky(g + 1e-9 * np.trace(g) / dim * np.eye(dim))).T))
        forget(after)
    both = y.join(f.withColumnRenamed("vec", "f"), "id")
    return both.select("id", F.concat(unit_vector(F.col("vec")), unit_vector(F.col("f"))).alias("vec"))


def orthogonal_polar(g: np.ndarray) -> np.ndarray:
    """The orthogonal matrix nearest to g."""
    u, _, vt = np.linalg.svd(g)
    return u @ vt


def gram(y: DataFrame, other: str | None = None) -> np.ndarray:
    """The sum over all rows of each vector with itself, or with the one in column other; a task sums up its own first."""

    def run(batches):
        total = 0
        for p in batches:
            if len(p):
                x = np.stack(p["vec"].to_numpy()).astype(float)
                total = total + x.T @ (x if other is None else np.stack(p[other].to_numpy()).astype(float))
        if np.ndim(total):
            yield pd.DataFrame({"rows": [len(total)], "g": [total.ravel()]})

    rows = y.select("vec", *([other] if other else [])).mapInPandas(run, "rows int, g array<double>").collect()
    if not rows:
        return np.zeros((0, 0))
    return np.sum([r.g for r in rows], axis=0).reshape(rows[0].rows, -1)


def sinkhorn(cost: DataFrame, reg: float = 0.05, sweeps: int = 50) -> DataFrame:
    """u, v, p from u, v, cost: rows and columns scaled in turn until both sum to one."""
    p = cost.select("u", "v", F.exp(-F.col("cost") / reg).alias("p"))
    for k in range(sweeps):
        for key in ("u", "v"):
            p = p.join(p.groupBy(key).agg(F.sum("p").alias("s")), key).select("u", "v", (F.col("p") / F.col("s")).alias("p"))
        if k % 5 == 4:
            p = checkpointed(p)
    return p


def transport(cost: np.ndarray, reg: float, sweeps: int) -> np.ndarray:
    k = np.exp(-(cost - cost.min(1, keepdims=True)) / reg) + 1e-300
    for _ in range(sweeps):
        k /= k.sum(1, keepdims=True)
        k /= k.sum(0, keepdims=True)
    return k


def fit_rotation(y1: np.ndarray, y2: np.ndarray, f1: np.ndarray | None = None, f2: np.ndarray | None = None, outer: int = 20, sweeps: int = 50, reg: float = 0.05) -> tuple[np.ndarray, np.ndarray, list[float]]:
    """Q and a transport P that bring y1 Q to P y2, in turn; the start is a transport of structural features if given."""
    unit = lambda x: x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-12)
    if f1 is not None and f2 is not None:
        both = np.vstack([f1, f2])
        middle, scale = both.mean(0), both.std(0) + 1e-9
        a, b = (f1 - middle) / scale, (f2 - middle) / scale
        p = transport((a * a).sum(1)[:, None] + (b * b).sum(1)[None] - 2 * a @ b.T, reg * a.shape[1], sweeps)
        q = orthogonal_polar(y1.T @ p @ y2)
    else:
        q = np.eye(y1.shape[1])
    history, best = [], None
    for _ in range(outer):
        cost = 1 - unit(y1 @ q) @ unit(y2).T
        p = transport(cost, reg, sweeps)
        q = orthogonal_polar(y1.T @ p @ y2)
        history.append(float(np.linalg.norm(y1 @ q - p @ y2)))
        if best is None or history[-1] < best[0]:
            best = history[-1], q, p
    return best[1], best[2], history


def anchors(f1: DataFrame, f2: DataFrame, most: int | None = None) -> DataFrame:
    """u, v, sim: vertices that are each other's nearest by features; the most alike of them, if so many are enough."""
    met = nearest(f1, f2, 1, side="mutual")
    return met if most is None else met.orderBy(F.desc("sim"), F.xxhash64("u"), "u").limit(most)


def landmark_rows(y: DataFrame, f: DataFrame, ids: DataFrame | None) -> pd.DataFrame:
    """id, vec, f of all vertices, or of those in ids (a bounded number)."""
    own = y.select("id", "vec").join(f.select("id", F.col("vec").alias("f")), "id")
    return (own if ids is None else own.join(F.broadcast(ids.toDF("id")), "id")).orderBy("id").toPandas()


def subspace_align(y1: DataFrame, y2: DataFrame, init: str = "structural", f1: DataFrame | None = None, f2: DataFrame | None = None, landmarks: int = LANDMARKS, refine: int = 2, known: DataFrame | None = None, **how) -> tuple[DataFrame, DataFrame, np.ndarray]:
    """The first embedding rotated onto the second, the second as it is, and the rotation.

    init, with features f1, f2 of both sides:
    structural: a transport between landmarks, started from the features.  Landmarks are all
    vertices where they are few, else those that are each other's nearest by features, so that
    landmarks of one side have their partners among those of the other;
    anchors: pairs that are known (u, v), or each other's nearest by features, taken as they are;
    identity: none.
    Then refine rounds go over all vertices: those that are each other's nearest after the
    rotation fit the next one, from a sum over all of them in Spark.
    """
    dim = len(y2.select("vec").first().vec) if not y2.isEmpty() else 1
    q = np.eye(dim)
    if init == "anchors" or known is not None:
        q = _fitted(y1, y2, known if known is not None else anchors(f1, f2))
    elif init == "structural" and f1 is not None and f2 is not None:
        some = None if fits_broadcast(y1, landmarks) and fits_broadcast(y2, landmarks) else checkpointed(anchors(f1, f2, landmarks))
        a, b = (landmark_rows(y, f, some if some is None else some.select(k)) for y, f, k in ((y1, f1, "u"), (y2, f2, "v")))
        if len(a) and len(b):
            mat = lambda p, c: np.stack(p[c].to_numpy()).astype(float)
            q = fit_rotation(mat(a, "vec"), mat(b, "vec"), mat(a, "f"), mat(b, "f"), **how)[0]
    for _ in range(refine):
        q = q @ _fitted(rotated(y1, q), y2, nearest(rotated(y1, q), y2, 1, side="mutual"))
    return rotated(y1, q), y2, q


def _fitted(y1: DataFrame, y2: DataFrame, pairs: DataFrame) -> np.ndarray:
    """The rotation that brings the first of each pair (u, v) nearest to the second."""
    both = pairs.select("u", "v").join(y1.select(F.col("id").alias("u"), "vec"), "u").join(y2.select(F.col("id").alias("v"), F.col("vec").alias("other")), "v")
    g = gram(both, "other")
    return orthogonal_polar(g) if g.size else np.eye(len(y2.select("vec").first().vec))


def times(y: DataFrame, m: np.ndarray) -> DataFrame:
    """id, vec: every vector times a matrix of fixed size."""

    @F.pandas_udf("array<double>")
    def turn(v: pd.Series) -> pd.Series:
        return pd.Series(list(np.stack(v.to_numpy()) @ m))

    return y.select("id", turn("vec").alias("vec"))


rotated = times


def vector_sums(rows: DataFrame, key: str, most: int = 65_536) -> DataFrame:
    """key, n, vec: the sum of the vectors of each key by a grouped Arrow function.

    Keys with more than most rows are summed in pieces first, so no task holds more of them at
    once.  Rows with a null key or vector are left out.
    """

    @F.pandas_udf("array<double>")
    def total(v: pd.Series) -> list:
        return np.stack(v.to_numpy()).sum(0).tolist()

    with_count = rows.where(F.col(key).isNotNull() & F.col("vec").isNotNull()).select(key, F.concat(F.col("vec").cast("array<double>"), F.array(F.lit(1.0))).alias("vec"))
    size = with_count.groupBy(key).agg(F.ceil(F.count("*") / most).cast("int").alias("pieces"))
    piece = F.pmod(F.xxhash64("vec"), F.col("pieces")).cast("int").alias("piece")
    parts = with_count.join(size, key).select(key, "vec", piece).groupBy(key, "piece").agg(total("vec").alias("vec"))
    whole = parts.groupBy(key).agg(total("vec").alias("vec"))
    return whole.select(key, F.element_at("vec", -1).cast("long").alias("n"), F.slice("vec", F.lit(1), F.size("vec") - 1).alias("vec"))
