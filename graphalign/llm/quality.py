"""Quality classifier by co-training.

Two views of a document: its content (shapes and endings of its words, words repeated at once,
shares of kinds of characters, lines, lengths) and the page's metadata (the columns language,
source and number of characters; nothing of the text).  Each view has a logistic classifier.  In
every round each classifier gives the other those of all unlabelled documents that it is most
sure of, with its own verdict as label.  At the end both are calibrated on what classifiers
without them say of each fifth of the labelled rows, and the sum of their calibrated log-odds,
weighted by how well each tells the classes apart there, scores all documents.  Log-odds are
bounded before that by the number of labelled rows of the rarer class.

Features are made once and written to the shared folder as half-precision numbers; rounds and
scores read those.

Edge cases: null and empty texts have zero content; null language or source is a value of its
own, a null number of characters is none; null labels are not learnt from, and of several labels
of a doc_id the larger counts; with one class or no label at all the score is that class's share;
rows without doc_id give no pseudo-label, and rows that repeat one give at most one; repeated
rows are scored each; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, let_go, table, texts, trimmed
from .toxicity import remainder

WORD = 500  # hashed features of words
CONTENT = 512  # with the others of the text
META = 64
SAMPLE = (1_500, 1_500)  # most good and bad labelled documents that are learnt from
ROUNDS = 4
SHARED = 150  # documents of each class that one view gives the other in a round, of all unlabelled ones
SURE = 0.95
HELD = 5
FOLDS = 5
REMEMBERED = 100_000

_SHAPE = bytes(65 if 65 <= b <= 90 else 97 if 97 <= b <= 122 or b > 127 else 57 if 48 <= b <= 57 else b for b in range(256))


def word_features(word: bytes) -> tuple[int, ...]:
    """The shape (runs of A, a, 9 as one; other signs stay) and the last three bytes' shape."""
    shape = word.translate(_SHAPE)
    runs = bytes(c for i, c in enumerate(shape) if i == 0 or c != shape[i - 1])
    return zlib.crc32(b"s" + runs[:40]) % WORD, zlib.crc32(b"e" + shape[-3:]) % WORD


class Content:
    """Turns texts into the content view; the last feature is the share of words equal to the one before."""

    def __init__(self):
        let_go()
        self.known: dict[bytes, tuple[int, ...]] = {}

    def __call__(self, raw: bytes, words: list[bytes]) -> np.ndarray:
        out = np.zeros(CONTENT)
        if raw:
            n = np.bincount(np.frombuffer(raw, np.uint8), minlength=256)
            size = len(raw)
            letters = n[65:91].sum() + n[97:123].sum() + n[128:].sum()
            signs = n[33:48].sum() + n[58:65].sum() + n[91:97].sum() + n[123:127].sum()
            plain = n[[33, 34, 39, 40, 41, 44, 45, 46, 58, 59, 63]].sum()
            out[WORD : WORD + 10] = (
                np.log1p(size) / 10, np.log1p(len(words)) / 8, 4 * n[65:91].sum() / max(1, letters), 4 * n[48:58].sum() / size, 10 * (signs - plain) / size,
                10 * plain / size, 20 * n[10] / size, size / max(1, len(words)) / 10, len(set(words)) / max(1, len(words)), 20 * n[33] / size,
            )
        if not words:
            return out
        known = self.known
        if len(known) >= REMEMBERED:
            known.clear()
        ids = []
        for w in words:
            f = known.get(w)
            if f is None:
                f = known[w] = word_features(w)
            ids.append(f)
        out[:WORD] = np.bincount(np.array(ids).ravel(), minlength=WORD) / len(words)
        out[-1] = 4 * sum(map(bytes.__eq__, words, words[1:])) / len(words)
        return out


def meta(lang: str | None, source: str | None, n_chars: int | None) -> np.ndarray:
    out = np.zeros(META)
    out[16 + zlib.crc32(f"l{lang}".encode()) % 16] = 0.3
    out[32 + zlib.crc32(f"s{source}".encode()) % 32] = 0.3
    if n_chars is not None:
        out[:16] = 0.3 * np.maximum(0, 1 - np.abs(np.log2(max(0, n_chars) + 1) - np.arange(16)))
    return out


def fit(x: np.ndarray, y: np.ndarray, w: np.ndarray | None = None, steps: int = 150, l2: float = 1e-4) -> np.ndarray:
    """Logistic regression by Adam, both classes weighing the same; the last weight is the bias."""
    x = np.hstack([x, np.ones((len(x), 1))])
    w = np.zeros(x.shape[1]) if w is None else w.copy()
    share = np.where(y == 1, 0.5 / max(1, (y == 1).sum()), 0.5 / max(1, (y == 0).sum()))
    m, v = np.zeros_like(w), np.zeros_like(w)
    for t in range(1, steps + 1):
        g = x.T @ (share * (1 / (1 + np.exp(-np.clip(x @ w, -30, 30))) - y)) + l2 * w
        m += 0.1 * (g - m)
        v += 0.02 * (g * g - v)
        w -= 0.3 * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.98**t)) + 1e-6)
    return w


def logit(x: np.ndarray, w: np.ndarray) -> np.ndarray:
    return x @ w[:-1] + w[-1]


def calibrate(z: np.ndarray, y: np.ndarray) -> tuple[float, float]:
    """Slope and offset that turn log-odds into those of the labels (Platt), by Newton steps that are halved until they help."""
    goal = np.where(y == 1, (y.sum() + 1) / (y.sum() + 2), 1 / ((1 - y).sum() + 2))

    def loss(ab: np.ndarray) -> float:
        t = ab[0] * z + ab[1]
        return float((np.logaddexp(0, t) - goal * t).sum() + 0.5 * (ab[0] - 1) ** 2 + 0.05 * ab[1] ** 2)

    ab = np.array([1.0, 0.0])
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(ab[0] * z + ab[1], -30, 30)))
        r, s = p - goal, p * (1 - p)
        h = np.array([[(s * z * z).sum() + 1, (s * z).sum()], [(s * z).sum(), s.sum() + 0.1]])
        d, size = np.linalg.solve(h, [(r * z).sum() + ab[0] - 1, r.sum() + 0.1 * ab[1]]), 1.0
        while size > 1e-4 and loss(ab - size * d) > loss(ab):
            size /= 2
        if size <= 1e-4 or abs(d).max() < 1e-8:
            break
        ab = ab - size * d
    return max(float(ab[0]), 0.0), float(ab[1])


class CoTrained:
    def __init__(self, content: np.ndarray, metadata: np.ndarray, scale: list[tuple[float, float]], weight: tuple[float, float], prior: float = 0.0, most: float = np.inf):
        self.w, self.scale, self.weight, self.prior, self.most = (content, metadata), scale, weight, prior, most

    def log_odds(self, views: tuple[np.ndarray, np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        each = [a * np.clip(logit(x, w), -self.most, self.most) + b for x, w, (a, b) in zip(views, self.w, self.scale, strict=True)]
        return each[0], each[1], self.prior + self.weight[0] * each[0] + self.weight[1] * each[1]


Given = tuple[tuple[np.ndarray, np.ndarray], np.ndarray]  # both views of some documents, and their verdicts


def co_train(labelled: tuple[np.ndarray, np.ndarray], y: np.ndarray, surest: Callable[[list[np.ndarray]], list[Given]]) -> CoTrained:
    """labelled: the two views as matrices with a row for each document; y: 1 good, 0 bad.

    surest: for the classifiers of both views, what each gives the other.
    """
    if len(y) == 0 or y.min() == y.max():
        share = float(y.mean()) if len(y) else 0.5
        return CoTrained(np.zeros(CONTENT + 1), np.zeros(META + 1), [(0.0, 0.0)] * 2, (0.0, 0.0), float(np.log((share + 1e-3) / (1 - share + 1e-3))))
    pools = [(x, y) for x in labelled]
    ws = [fit(*p) for p in pools]
    for _ in range(ROUNDS):
        given = surest(ws)
        for v in (0, 1):
            both, verdict = given[1 - v]
            pools[v] = np.vstack([pools[v][0], both[v]]), np.concatenate([pools[v][1], verdict])
            ws[v] = fit(*pools[v], w=ws[v], steps=60)
    fold = np.empty(len(y), int)
    for k in (0, 1):
        fold[y == k] = np.arange((y == k).sum()) % FOLDS
    most = float(np.log1p(min((y == 0).sum(), (y == 1).sum())))  # so few rows tell no larger odds
    scale, right = [], []
    for x, (px, py) in zip(labelled, pools, strict=True):
        z = np.empty(len(y))
        for k in range(FOLDS):
            z[fold == k] = logit(x[fold == k], fit(*(np.concatenate([v[: len(y)][fold != k], v[len(y) :]]) for v in (px, py))))
        a, b = calibrate(np.clip(z, -most, most), y)
        scale.append((a, b))
        # the mean over both classes: a view that calls every document good is right as often as there are good ones, and tells nothing
        good = np.clip(z, -most, most) * a + b > 0
        right.append(max(0.0, (good[y == 1].mean() + (~good)[y == 0].mean()) / 2 - 0.5) + 1e-6)
    return CoTrained(ws[0], ws[1], scale, (2 * right[0] / sum(right), 2 * right[1] / sum(right)), most=most)


def views(docs: DataFrame) -> DataFrame:
    """doc_id, text, lang, source, n_chars as the operator reads them."""
    have = {c.lower() for c in docs.columns}
    named = docs.select("doc_id", "text", *[(F.col(c) if c in have else F.lit(None)).cast(kind).alias(c) for c, kind in (("lang", "string"), ("source", "string"), ("n_chars", "long"))])
    texts(docs)  # for the size of Arrow batches
    return named.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce("text", F.lit("")).cast("binary").alias("text"), "lang", "source", "n_chars")


def rows_of(features: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Both views, a row for each document, from their packed numbers."""
    x = np.frombuffer(b"".join(features), np.float16).reshape(len(features), CONTENT + META).astype(np.float32)
    return x[:, :CONTENT], x[:, CONTENT:]


def packed(rows, content: Content) -> list[bytes]:
    out = []
    for raw, lang, source, n_chars in rows:
        out.append(np.concatenate([content(raw, raw.split()), meta(lang, source, n_chars)]).astype(np.float16).tobytes())
    return out


def features(docs: DataFrame) -> DataFrame:
    """doc_id and both views of every document, packed."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        content = Content()
        for batch in batches:
            rows = zip((x.as_py() for x in batch.column(1)), *(batch.column(k).to_pylist() for k in (2, 3, 4)), strict=True)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(packed(rows, content), pa.binary())], ["doc_id", "f"])

    return views(docs).mapInArrow(trimmed(run), "doc_id long, f binary")


def each_logit(made: DataFrame, ws: list[np.ndarray]) -> DataFrame:
    """doc_id and the log-odds of either classifier."""
    held = made.sparkSession.sparkContext.broadcast(ws)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            zs = [np.round(logit(x, w), 9) for x, w in zip(rows_of(batch.column(1).to_pylist()), held.value, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, zs)], ["doc_id", "z0", "z1"])

    return made.mapInArrow(run, "doc_id long, z0 double, z1 double")


def learn(docs: DataFrame, labels: DataFrame, made: DataFrame | None = None) -> CoTrained:
    """Learns from bounded samples of labelled rows, drawn by a hash of the id outside the held-out fifth, and from all rows without label.

    In a round all of those are scored in Spark, and the few that each view is surest of come to the driver.
    """
    spark = docs.sparkSession
    scratch = Scratch(spark)
    made = made if made is not None else scratch.put(features(docs), "features")
    known = labels.where("quality is not null and doc_id is not null").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max(F.col("quality").cast("int")).alias("y"))
    train = known.where(remainder(F.col("doc_id"), HELD) != 0)
    drawn = lambda y, n: train.where(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
    fetch = lambda ids: made.join(F.broadcast(ids), "doc_id").groupBy("doc_id", *ids.columns[1:]).agg(F.min("f").alias("f")).orderBy(F.xxhash64("doc_id"), "doc_id").collect()  # noqa: E731  ids are bounded
    rows = fetch(drawn(1, SAMPLE[0]).unionByName(drawn(0, SAMPLE[1])))
    y = np.array([r.y for r in rows], np.float64)
    given: list[set[int]] = [set(), set()]  # ids that each view has been given, at most 2 * SHARED a round

    def surest(ws: list[np.ndarray]) -> list[Given]:
        least = float(np.log(SURE / (1 - SURE)))
        free = scratch.put(each_logit(made.where("doc_id is not null"), ws).where(f"abs(z0) >= {least} or abs(z1) >= {least}").join(known, "doc_id", "left_anti"), f"round-{len(given[0])}-{len(given[1])}")
        out = []
        for v in (0, 1):
            new, verdict = [], {}
            for k, sign in ((1, 1), (0, -1)):
                gone = spark.createDataFrame([(i,) for i in given[1 - v]], "doc_id long")
                sure = free.where(F.col(f"z{v}") * sign >= least).join(F.broadcast(gone), "doc_id", "left_anti")
                best = sure.groupBy("doc_id").agg(F.max(F.col(f"z{v}") * sign).alias("z")).orderBy(F.desc("z"), "doc_id").limit(SHARED).collect()
                new += [r.doc_id for r in best]
                verdict |= {r.doc_id: k for r in best}
            got = fetch(spark.createDataFrame([(i,) for i in new], "doc_id long")) if new else []
            given[1 - v].update(new)
            out.append((rows_of([bytes(r.f) for r in got]), np.array([verdict[r.doc_id] for r in got], np.float64)))
        return out

    return co_train(rows_of([bytes(r.f) for r in rows]), y, surest)


def score(docs: DataFrame, model: CoTrained, made: DataFrame | None = None) -> DataFrame:
    """doc_id, text_score, meta_score, score and keep for every document; made: its features, if they are there."""
    held = docs.sparkSession.sparkContext.broadcast(model)
    made = made if made is not None else features(docs)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            odds = [1 / (1 + np.exp(-np.clip(z, -30, 30))) for z in held.value.log_odds(rows_of(batch.column(1).to_pylist()))]
            yield pa.RecordBatch.from_arrays([batch.column(0), *map(pa.array, odds)], ["doc_id", "text_score", "meta_score", "score"])

    return made.mapInArrow(trimmed(run), "doc_id long, text_score double, meta_score double, score double").withColumn("keep", F.col("score") >= 0.5)


def keep_good(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """The documents that are not rejected, with all their columns; features are made again beside the rows, so no text is shuffled."""
    held = docs.sparkSession.sparkContext.broadcast(learn(docs, labels))
    texts(docs)
    names = [c.lower() for c in docs.columns]
    at = {c: names.index(c) for c in ("text", "lang", "source", "n_chars") if c in names}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        content = Content()
        for batch in batches:
            get = lambda c, b=batch: b.column(at[c]).to_pylist() if c in at else [None] * b.num_rows
            rows = zip(((t or "").encode() for t in get("text")), get("lang"), get("source"), get("n_chars"), strict=True)
            yield batch.filter(pa.array(held.value.log_odds(rows_of(packed(rows, content)))[2] >= 0))

    return docs.mapInArrow(trimmed(run), docs.schema)


def op7_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    made = Scratch(spark).put(features(docs), "features")
    scored = score(docs, learn(docs, table(spark, sf_dir, "labels"), made), made)
    return scored.select("doc_id", F.coalesce(remainder(F.col("doc_id"), HELD) == 0, F.lit(False)).alias("held_out"), "text_score", "meta_score", "score", F.col("keep").cast("int").alias("predicted"))
