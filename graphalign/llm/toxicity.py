"""Toxicity: subword-bag embeddings averaged into a linear softmax.

A word is the mean of the vectors of its character n-grams and of itself (hashed buckets), a
window the mean over its places (equal words count once), and two linear outputs give a softmax; buckets and outputs are
trained jointly in numpy.  A document counts by its worst window, so that length does not dilute
it.  A misspelling that was never seen shares most n-grams with the word, hence its vector.

Edge cases: null and empty texts, and texts without letters, get the score of an empty window;
labels that are null are not learnt from; if one class has no label, all scores are the share of
the other; repeated rows are scored each; extra columns are ignored.
"""

from __future__ import annotations

import zlib
from array import array
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, texts

BUCKETS = 1 << 16
DIM = 4
WINDOW, STRIDE = 16, 8  # words, equal ones of a window count once; windows overlap, so that words close together are in one
SAMPLE = (1_200, 4_000)  # most toxic and most other labelled documents that are learnt from
RARE = 6, 0.008  # n-grams keep a zero vector that occur less often than so many times and than in this share of the toxic documents
TOGETHER = 200_000  # words of texts that are scored together
REMEMBERED = 400_000  # words in each of the two generations that a worker keeps

_LETTERS = bytes(b + 32 if 65 <= b <= 90 else b if 97 <= b <= 122 or b > 127 else 32 for b in range(256))


def words(raw: bytes) -> list[bytes]:
    return raw.translate(_LETTERS).split()


def places(n: int) -> range:
    """Where the windows of n words begin."""
    return range(0, max(1, n - WINDOW + STRIDE), STRIDE) if n else range(0)


def buckets(word: bytes) -> list[int]:
    """Buckets of a word's n-grams of 3 to 5 characters, its ends marked, and of the whole word; of a very long word, all too."""
    text = "<" + word.decode("utf-8", "replace") + ">"
    out = {zlib.crc32(text.encode()) & (BUCKETS - 1)}
    for n in (3, 4, 5):
        for i in range(len(text) - n + 1):
            out.add(zlib.crc32(text[i : i + n].encode()) & (BUCKETS - 1))
    return sorted(out)


def _crc_table() -> np.ndarray:
    t = np.arange(256, dtype=np.uint32)
    for _ in range(8):
        t = (t >> 1) ^ (t & 1) * np.uint32(0xEDB88320)
    return t


_CRC = _crc_table()


def buckets_of(ws: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """Numbers of words and their buckets(), each pair once, in rising order: the checksums of all n-grams grow a character at a time."""
    whole = [b"<" + w.decode("utf-8", "replace").encode() + b">" for w in ws]
    raw = np.frombuffer(b"".join(whole), np.uint8)
    first = np.flatnonzero((raw & 0xC0) != 0x80)  # bytes at which characters begin
    owner = np.repeat(np.arange(len(ws)), [len(w) for w in whole])[first]
    end = np.append(first[1:], len(raw))
    crc = np.full(len(first), 0xFFFFFFFF, np.uint32)
    pairs = [np.arange(len(ws)) * BUCKETS + (np.array([zlib.crc32(w) for w in whole], np.int64) & (BUCKETS - 1))]
    for n in range(1, 6):
        here = np.flatnonzero(owner[: max(0, len(owner) - n + 1)] == owner[n - 1 :])
        for j in range(4):
            at = first[here + n - 1] + j
            there = at < end[here + n - 1]
            at, some = at[there], here[there]
            crc[some] = _CRC[(crc[some] ^ raw[at]) & 255] ^ (crc[some] >> 8)
            if not len(some):
                break
        if n >= 3:
            pairs.append(owner[here] * BUCKETS + (~crc[here] & (BUCKETS - 1)))
    pairs = np.sort(np.concatenate(pairs))
    pairs = pairs[np.diff(pairs, prepend=-1) != 0]
    return pairs // BUCKETS, pairs % BUCKETS


def remainder(doc_id: Column, n: int) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % n


def sample(docs: DataFrame, labels: DataFrame, column: str, held: int, bounds: tuple[int, int]) -> list[tuple[bytes, int]]:
    """Whole texts and labels of a bounded sample, drawn by a hash of the id among rows that are not held out."""
    known = labels.where(f"{column} is not null and doc_id is not null").select("doc_id", F.col(column).cast("int").alias("y")).where(remainder(F.col("doc_id"), held) != 0)
    drawn = lambda y, n: known.where(F.col("y") == y).orderBy(F.xxhash64("doc_id"), "doc_id").limit(n)
    ids = drawn(1, bounds[0]).unionByName(drawn(0, bounds[1])).groupBy("doc_id").agg(F.max("y").alias("y"))  # bounded, so that it may be broadcast; of several labels the larger
    rows = texts(docs).join(F.broadcast(ids), "doc_id").orderBy("doc_id").limit(2 * sum(bounds)).collect()
    return [(bytes(r.text), r.y) for r in rows]


class Known(dict):
    """Numbers of words, in the order in which they were met, and their values; values of the generation before are taken over."""

    def __init__(self, weight: np.ndarray, old: Known | None = None):
        self.weight, self.old, self.fresh = weight, old, []
        self.values = array("d")

    def __missing__(self, w: bytes) -> int:
        self.fresh.append(w)
        self[w] = len(self)
        return len(self) - 1

    def settle(self) -> None:
        """Values of the words met since the last call, all at once."""
        old = {} if self.old is None else self.old
        at = [old.get(w) for w in self.fresh]
        new = [w for w, k in zip(self.fresh, at, strict=True) if k is None]
        if new:
            word, bucket = buckets_of(new)
            mean = iter((np.bincount(word, self.weight[bucket]) / np.bincount(word)).tolist())
        self.values.extend([next(mean) if k is None else self.old.values[k] for k in at])
        self.fresh = []


class Model:
    """Bucket vectors E and outputs W, b of the softmax; only their product is needed to score."""

    def __init__(self, weight: np.ndarray, bias: float):
        self.weight, self.bias, self.known = weight, bias, Known(weight)

    def __getstate__(self):
        return {"weight": self.weight, "bias": self.bias, "known": None}

    def all_odds(self, raws: Iterable[bytes]) -> np.ndarray:
        """Log odds of whole texts, some at a time."""
        out, held, size = [], [], 0
        for raw in raws:
            if self.known is None or len(self.known) >= REMEMBERED and not held:
                if self.known is not None:
                    self.known.old = None
                self.known = Known(self.weight, self.known)
            ws = words(raw)
            held.append(np.fromiter(map(self.known.__getitem__, ws), np.int32, len(ws)))
            size += len(ws)
            if size >= TOGETHER:
                out.append(self._worst(held))
                held, size = [], 0
        if held:
            out.append(self._worst(held))
        return self.bias + np.concatenate(out or [np.empty(0)]) / WINDOW

    def odds(self, raw: bytes) -> float:
        return float(self.all_odds([raw])[0])

    def _worst(self, texts: list[np.ndarray]) -> np.ndarray:
        """The largest sum of distinct words' values in a window, for each text of numbers of words; 0 for one without words.

        Texts are filled up to whole strides, and a window is two of them side by side: a word counts in the first
        where none before it in the stride equals it, in the second where none in both strides does.
        """
        self.known.settle()
        n = np.array([len(t) for t in texts])
        strides = np.maximum(1, -(-n // STRIDE))
        start = np.cumsum(strides) - strides
        at = np.arange(n.sum()) + np.repeat(start * STRIDE - (np.cumsum(n) - n), n)
        number, value = np.full(strides.sum() * STRIDE, -1, np.int32), np.zeros(strides.sum() * STRIDE)
        number[at] = every = np.concatenate(texts)
        value[at] = np.frombuffer(self.known.values, np.float64)[every] if len(every) else 0.0
        place = (np.arange(len(number)) % STRIDE).astype(np.int8)
        alone, new = np.ones(len(number), bool), np.ones(len(number), bool)
        for d in range(1, min(WINDOW, len(number))):
            same = number[d:] == number[:-d]
            new[d:] &= ~(same & (place[d:] >= d - STRIDE))
            if d < STRIDE:
                alone[d:] &= ~(same & (place[d:] >= d))
        total = (value * alone).reshape(-1, STRIDE).sum(1)
        more = (value * new).reshape(-1, STRIDE).sum(1)
        single = total[start]
        total[:-1] += more[1:]
        total[start + strides - 1] = np.where(strides == 1, single, -np.inf)
        return np.maximum.reduceat(total, start)

    def scores(self, raws: Iterable[bytes]) -> np.ndarray:
        return 1 / (1 + np.exp(-np.clip(self.all_odds(raws), -30.0, 30.0)))

    def score(self, raw: bytes) -> float:
        return float(self.scores([raw])[0])


def train(rows: list[tuple[bytes, int]], steps: int = 40) -> Model:
    """A model whose bias is set on every fifth document, which is kept aside, so that its verdicts err least there."""
    aside, rest = rows[::5], [r for i, r in enumerate(rows) if i % 5]
    if {t for _, t in aside} != {0, 1} or {t for _, t in rest} != {0, 1}:
        return _train(rows, steps)
    model = _train(rest, steps)
    y = np.array([t for _, t in aside])
    odds = model.all_odds(raw for raw, _ in aside)
    order = np.argsort(odds, kind="stable")
    wrong = np.r_[0, np.cumsum(np.where(y[order] == 1, 1, -2))] + 2 * (y == 0).sum()  # with the cut before each place
    z = np.r_[odds[order[0]] - 1, odds[order], odds[order[-1]] + 1]
    best = np.flatnonzero(wrong == wrong.min())
    at = best[np.argmax(z[best + 1] - z[best])]  # the widest gap of those
    # unseen spellings get less than the toxic words learnt from: the cut is nearer to what is not toxic
    return Model(model.weight, model.bias - float(2 * z[at] + z[at + 1]) / 3)


def _train(rows: list[tuple[bytes, int]], steps: int, seed: int = 7) -> Model:
    """Full-batch Adam over windows: first all windows of a document, then its worst one alone."""
    y = np.array([r[1] for r in rows], np.float64)
    if len(rows) == 0 or y.min() == y.max():
        share = float(y.mean()) if len(rows) else 0.5
        return Model(np.zeros(BUCKETS), float(np.log(max(share, 1e-3) / max(1 - share, 1e-3))))
    index: dict[bytes, int] = {}
    tokens, starts, owner = array("i"), [], []
    for d, (raw, _) in enumerate(rows):
        ws = words(raw)
        for i in places(len(ws)):
            starts.append(len(tokens))
            owner.append(d)
            tokens.extend([index.setdefault(w, len(index)) for w in sorted(set(ws[i : i + WINDOW]))])
    tokens, starts, owner = np.array(tokens), np.array(starts, np.int64), np.array(owner, np.int64)
    window = np.repeat(np.arange(len(starts), dtype=np.int32), np.diff(np.append(starts, len(tokens))))
    grams = len(index)
    word, flat = buckets_of(list(index))
    lens = np.bincount(word, minlength=grams)
    often = np.bincount(flat, np.bincount(tokens, minlength=grams)[word], BUCKETS) >= max(RARE[0], RARE[1] * y.sum())
    keep = often[flat]
    flat, word = flat[keep], word[keep]
    rng = np.random.default_rng(seed)
    e, w, b = rng.normal(0, 0.05, (BUCKETS, DIM)) * often[:, None], rng.normal(0, 1, (2, DIM)), np.zeros(2)
    state = [[np.zeros_like(p), np.zeros_like(p)] for p in (e, w, b)]
    first = np.flatnonzero(np.r_[True, owner[1:] != owner[:-1]])
    per_doc = 1 / np.bincount(owner, minlength=len(rows))[owner] / len(first)
    for step in range(1, steps + 1):
        v = np.stack([np.bincount(word, e[flat, k], grams) for k in range(DIM)], 1) / lens[:, None]
        x = np.stack([np.add.reduceat(v[tokens, k], starts) for k in range(DIM)], 1) / WINDOW
        z = x @ w.T + b
        p = np.exp(z - z.max(1, keepdims=True))
        p /= p.sum(1, keepdims=True)
        weight = per_doc
        if step > steps // 4:
            worst = np.maximum.reduceat(p[:, 1], first)
            weight = np.where(p[:, 1] >= np.repeat(worst, np.diff(np.append(first, len(owner)))), 1 / len(first), 0)
        g = p.copy()
        g[np.arange(len(owner)), y[owner].astype(int)] -= 1
        g *= weight[:, None]
        gx = (g @ w) / WINDOW
        gv = np.stack([np.bincount(tokens, gx[window, k], grams) for k in range(DIM)], 1) / lens[:, None]
        ge = np.stack([np.bincount(flat, gv[word, k], BUCKETS) for k in range(DIM)], 1)
        for p_, g_, (m1, m2), rate in zip((e, w, b), (ge, g.T @ x, g.sum(0)), state, (0.3, 0.2, 0.2), strict=True):
            m1 += 0.1 * (g_ - m1)
            m2 += 0.02 * (g_ * g_ - m2)
            p_ -= rate * (m1 / (1 - 0.9**step)) / (np.sqrt(m2 / (1 - 0.98**step)) + 1e-8 + 1e-6)
        e *= 0.99
    d = w[1] - w[0]
    return Model(e @ d, float(b[1] - b[0]))


def score(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id and score of every whole text.  The model that is broadcast has a fixed size (0.5 MB)."""
    held = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = held.value
        for batch in batches:
            out = m.scores(raw.as_py() for raw in batch.column(1))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(out, pa.float64())], ["doc_id", "score"])

    return texts(docs).mapInArrow(run, "doc_id long, score double")


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = train(sample(docs, table(spark, sf_dir, "labels"), "toxic", 5, SAMPLE))
    return score(docs, model).select("doc_id", F.coalesce(remainder(F.col("doc_id"), 5) == 0, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
