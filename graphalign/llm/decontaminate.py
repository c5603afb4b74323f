"""Benchmark decontamination by winnowing.

From each text the smallest hash of every window of consecutive k-grams is kept (the rightmost
of equal ones), so that any shared span of K + WINDOW - 1 = 10 words has a kept k-gram in common
on both sides.  Meeting fingerprints are extended in both directions along their diagonal; runs
of 10 equal words or more mark the document's words as hit.  Items of fewer than 10 words are
one window each and every run of their length is looked up.

Edge cases: null and empty texts have no words; items without words never match; items of equal
text all count; repeated documents each get their row; extra columns are ignored.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Words, grams, table, texts, trimmed

K, WINDOW = 5, 6
SPAN = K + WINDOW - 1
BLOCK_BYTES = 32_000_000  # of item texts in one broadcast index
SPANS = "array<struct<start:int,end:int>>"

#: Letters, digits and bytes above 7F belong to words, A-Z counts as lower case.
WORDS = [b + 32 if 65 <= b <= 90 else b if 48 <= b <= 57 or 97 <= b <= 122 or b > 127 else None for b in range(256)]


def winnow(h: np.ndarray, window: int = WINDOW) -> np.ndarray:
    """Places of the smallest hash of each window, the rightmost of equals; of a shorter text, of all."""
    if len(h) == 0:
        return np.empty(0, np.int64)
    if len(h) <= window:
        return np.array([len(h) - 1 - int(np.argmin(h[::-1]))])
    best = np.arange(window - 1, len(h))
    low = h[window - 1 :].copy()
    for back in range(1, window):
        other = h[window - 1 - back : len(h) - back]
        less = other < low
        low = np.where(less, other, low)
        best = np.where(less, np.arange(window - 1 - back, len(h) - back), best)
    return np.unique(best)


class Index:
    """Fingerprints of a block of items."""

    def __init__(self, items: list[tuple[int, bytes]]):
        self.ids, self.words = [], []
        fps, owner, place = [], [], []
        short: dict[int, list[tuple[int, int]]] = {}
        for (item, _), w in zip(items, Words(WORDS)(pa.array([raw for _, raw in items], pa.binary())), strict=True):
            if not len(w):
                continue
            n = len(self.ids)
            self.ids.append(item)
            self.words.append(w)
            if len(w) < SPAN:
                short.setdefault(len(w), []).append((int(grams(w, len(w))[0]), n))
                continue
            h = grams(w, K)
            at = winnow(h)
            fps.append(h[at])
            owner.append(np.full(len(at), n))
            place.append(at)
        cat = lambda xs, kind: np.concatenate(xs).astype(kind) if xs else np.empty(0, kind)
        fp, self.owner, self.place = cat(fps, np.uint64), cat(owner, np.int64), cat(place, np.int64)
        order = np.argsort(fp, kind="stable")
        self.fp, self.owner, self.place = fp[order], self.owner[order], self.place[order]
        self.short = {n: (np.array([h for h, _ in sorted(x)], np.uint64), [i for _, i in sorted(x)]) for n, x in short.items()}

    def find(self, w: np.ndarray) -> tuple[list[tuple[int, int]], set[int]]:
        """Hit spans of a document's words, and the items with occurring windows."""
        spans: list[tuple[int, int]] = []
        found: set[int] = set()
        if len(w) >= SPAN and len(self.fp):
            h = grams(w, K)
            at = winnow(h)
            lo, hi = np.searchsorted(self.fp, h[at], "left"), np.searchsorted(self.fp, h[at], "right")
            met = np.flatnonzero(hi > lo)
            if len(met):
                diagonals: set[tuple[int, int]] = set()
                for k in met:
                    s = slice(lo[k], hi[k])
                    diagonals.update(zip(self.owner[s].tolist(), (at[k] - self.place[s]).tolist(), strict=True))
                for item, d in diagonals:
                    own = self.words[item]
                    a, b = max(0, d), min(len(w), d + len(own))
                    same = np.flatnonzero(np.diff(np.concatenate(([0], (w[a:b] == own[a - d : b - d]).view(np.int8), [0]))))
                    for start, end in zip(same[::2].tolist(), same[1::2].tolist(), strict=True):
                        if end - start >= SPAN:
                            spans.append((a + start, a + end))
                            found.add(item)
        for n, (hashes, owner) in self.short.items():
            g = grams(w, n)
            i = np.searchsorted(hashes, g)
            for k in np.flatnonzero(hashes[np.minimum(i, len(hashes) - 1)] == g).tolist():
                spans.append((k, k + n))
                j = int(i[k])
                while j < len(hashes) and hashes[j] == g[k]:
                    found.add(owner[j])
                    j += 1
        return spans, {self.ids[i] for i in found}


def union(spans: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Spans that overlap or touch, as one."""
    out: list[tuple[int, int]] = []
    for a, b in sorted(spans):
        if out and a <= out[-1][1]:
            out[-1] = (out[-1][0], max(b, out[-1][1]))
        else:
            out.append((a, b))
    return out


def blocks(items: DataFrame, most: int = BLOCK_BYTES) -> Iterator[list[tuple[int, bytes]]]:
    """The items in blocks of bounded size, so that no index that is broadcast grows with the benchmark."""
    rows = texts(items.withColumnRenamed("item_id", "doc_id")).where("doc_id is not null")
    held, size = [], 0
    for r in rows.toLocalIterator():
        if held and size + len(r.text) > most:
            yield held
            held, size = [], 0
        held.append((r.doc_id, bytes(r.text)))
        size += len(r.text)
    if held:
        yield held


def find_hits(docs: DataFrame, items: DataFrame, most: int = BLOCK_BYTES) -> DataFrame:
    """doc_id, text, n_words, spans (of words) and items of every document; the text goes through each block's index once, without a shuffle."""
    sc = docs.sparkSession.sparkContext
    out = texts(docs).select("doc_id", "text", F.lit(0).cast("long").alias("n_words"), F.array().cast(SPANS).alias("spans"), F.array().cast("array<long>").alias("items"))
    kind = pa.list_(pa.struct([("start", pa.int32()), ("end", pa.int32())]))

    def through(index):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            hashes, x = Words(WORDS), index.value
            for batch in batches:
                n, spans, items = [], [], []
                for w, s, i in zip(hashes(batch.column(1)), batch.column(3).to_pylist(), batch.column(4).to_pylist(), strict=True):
                    new, found = x.find(w)
                    n.append(len(w))
                    spans.append([{"start": a, "end": b} for a, b in union([(y["start"], y["end"]) for y in s] + new)] if new else s)
                    items.append(sorted(found | set(i)) if found else i)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(spans, kind), pa.array(items, pa.list_(pa.int64()))], ["doc_id", "text", "n_words", "spans", "items"])

        return run

    some = False
    for block in blocks(items, most):
        some = True
        out = out.mapInArrow(through(sc.broadcast(Index(block))), f"doc_id long, text binary, n_words long, spans {SPANS}, items array<long>")
    if not some:
        out = out.mapInArrow(through(sc.broadcast(Index([]))), f"doc_id long, text binary, n_words long, spans {SPANS}, items array<long>")
    return out


def keep_clean(docs: DataFrame, items: DataFrame, most: int = BLOCK_BYTES) -> DataFrame:
    """The documents without hit words, with all their columns; one pass a block, no shuffle."""
    sc, at = docs.sparkSession.sparkContext, docs.columns.index("text")
    texts(docs)  # for the size of Arrow batches

    def without(index):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            hashes = Words(WORDS)
            for batch in batches:
                raw = pc.fill_null(batch.column(at), "").cast(pa.binary())
                yield batch.filter(pa.array([not index.value.find(w)[0] for w in hashes(raw)], pa.bool_()))

        return run

    for block in blocks(items, most):
        docs = docs.mapInArrow(trimmed(without(sc.broadcast(Index(block)))), docs.schema)
    return docs


def op5_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    hits = find_hits(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    n_hit = F.aggregate("spans", F.lit(0).cast("long"), lambda n, s: n + s["end"] - s["start"])
    ids = F.array_join(F.array_sort(F.transform(F.array_distinct("items"), lambda i: i.cast("string"))), ",")
    return hits.select(
        "doc_id", "n_words", n_hit.alias("n_hit"), F.size("items").cast("long").alias("n_items"), F.sha2(ids, 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"), "spans"
    ).drop("spans")


_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"
OP5_SQL = rf"""
WITH d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
b AS (SELECT item_id, {_WORDS} AS w FROM benchmark),
sizes AS (SELECT DISTINCT least(len(w), 10) AS n FROM b WHERE len(w) > 0),
items AS (SELECT DISTINCT item_id, least(len(w), 10) AS n, array_to_string(w[i:i + least(len(w), 10) - 1], ' ') AS g
  FROM (SELECT item_id, w, unnest(range(1, len(w) - least(len(w), 10) + 2)) AS i FROM b WHERE len(w) > 0)),
runs AS (SELECT doc_id, i, n, array_to_string(w[i:i + n - 1], ' ') AS g
  FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS i FROM d, sizes WHERE len(w) >= n)),
met AS (SELECT doc_id, i, n, item_id FROM runs JOIN items USING (n, g)),
hit AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + n)) AS p FROM met) GROUP BY doc_id),
own AS (SELECT doc_id, count(DISTINCT item_id) AS n_items, string_agg(DISTINCT item_id::VARCHAR, ',' ORDER BY item_id::VARCHAR) AS ids FROM met GROUP BY doc_id)
SELECT doc_id, len(w)::BIGINT AS n_words, coalesce(n_hit, 0) AS n_hit, coalesce(n_items, 0) AS n_items, sha256(coalesce(ids, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN hit USING (doc_id) LEFT JOIN own USING (doc_id)
"""
