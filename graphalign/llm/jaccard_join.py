"""N-gram Jaccard join by token-combination prefixes.

The tokens of a document are its distinct 5-word shingles.  All tokens have one order: rare ones
first, then frequent ones by count.  A prefix of a document is extended until a partner that
misses as many tokens as the threshold allows must still share a signature in it: a rare token
is a signature alone, tokens of the frequent classes are signatures in combinations of two or
three of one subclass.  Documents that meet in a signature are verified on their whole sets.

Equal sets are one node throughout.  Of the nodes that meet in a signature each is first paired
with the smallest and the one before; what is still unconnected after that is then paired in
full, so that no link between components is lost while large groups stay linear.

Edge cases: null and empty texts, and texts without words, have no shingles and link with
nothing; where rows of different texts have one doc_id, keep_one() decides row by row; fewer than five words are one shingle; rows of one doc_id count as one document each;
extra columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F
from pyspark.sql.types import LongType, StructField, StructType

from .common import Scratch, Words, grams, mix, table, texts, trimmed, unused
from .components import components

SHINGLE = 5
TABLE_ROWS = 1 << 17  # most entries of the table of frequent tokens, which is broadcast (2 MB); it only shapes the order
LOCAL_LEAST = 3  # times that a token must occur in CHUNK tokens of one task to be counted
CHUNK = 1_500_000
TRIPLES = 1024  # documents from which a token is used in threes
FAMILY = 64  # nodes of a large family that one task compares with all of that family
SALTS = 16  # parts of the signatures of frequent tokens
BITS = 1 << 22  # of the filter that picks the texts to read again
MAP, DENSE = 16, 700  # longs of the bit map of a set of up to DENSE tokens; twice as many for each doubling beyond
SHARED = "((4 * (na + nb) + 8) div 9)"  # tokens that linked sets of na and nb share at least


#: All bytes but white space belong to words, A-Z counts as lower case.
WORDS = [None if b == 32 or 9 <= b <= 13 else b + 32 if 65 <= b <= 90 else b for b in range(256)]


def shingles(w: np.ndarray) -> np.ndarray:
    """The sorted distinct shingle hashes of a text's word hashes."""
    return np.unique(grams(w, min(SHINGLE, len(w)))) if len(w) else w


def node_of(s: np.ndarray) -> int:
    return xxhash.xxh3_64_intdigest(s.tobytes()) - (1 << 63)


def frequent(docs: DataFrame, least: int = LOCAL_LEAST) -> tuple[np.ndarray, np.ndarray]:
    """Tokens that many documents have, with their counts; exact for those that are common in the tasks.

    Only the order of tokens depends on this table, never which documents link.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, held, size = Words(WORDS), [], 0
        seen: set[int] = set()

        def flush():
            t, n = np.unique(np.concatenate(held), return_counts=True)
            t, n = t[n >= least], n[n >= least]
            return pa.RecordBatch.from_arrays([pa.array(t.view(np.int64)), pa.array(n.astype(np.int64))], ["token", "n"])

        for batch in batches:
            for w in hashes(batch.column(1)):
                s = shingles(w)
                if not len(s) or (k := node_of(s)) in seen:
                    continue
                if len(seen) >= 100_000:
                    seen.clear()
                seen.add(k)
                held.append(s)
                size += len(s)
                if size >= CHUNK:
                    yield flush()
                    held, size = [], 0
        if held:
            yield flush()

    found = texts(docs).mapInArrow(trimmed(run), "token long, n long").groupBy("token").agg(F.sum("n").alias("n")).orderBy(F.desc("n"), "token").limit(TABLE_ROWS).collect()
    t, n = np.array([r.token for r in found], np.int64).view(np.uint64), np.array([r.n for r in found], np.int64)
    order = np.argsort(t)
    return t[order], n[order]


def levels() -> np.ndarray:
    """First sizes of the size levels: two sets that can link are in the same level or in neighbours."""
    out = [1]
    while out[-1] < 1 << 40:
        out.append(out[-1] * 5 // 4 + 1)
    return np.array(out)


LEVELS = levels()


def _combined(tokens: np.ndarray, k: int, tag: int) -> list[np.ndarray]:
    """Signatures of all k-combinations of tokens (in their order)."""
    m = len(tokens)
    i, j = np.triu_indices(m, 1)
    if k == 2:
        return [mix(tokens[i] * np.uint64(0x9E3779B97F4A7C15) + tokens[j] + np.uint64(tag))]
    out = []
    for a in range(m - 2):
        x, y = i[i > a], j[i > a]
        out.append(mix((tokens[a : a + 1] * np.uint64(0x9E3779B97F4A7C15) + tokens[x]) * np.uint64(0x9E3779B97F4A7C15) + tokens[y] + np.uint64(tag + 1)))
    return out


def signatures(s: np.ndarray, common: np.ndarray, count: np.ndarray, triples: int = TRIPLES) -> tuple[np.ndarray, np.ndarray]:
    """Signatures of a set: single rare tokens, and combinations of frequent ones."""
    n, none = len(s), np.empty(0, np.uint64)
    need = n // 5 + 1  # a partner misses n // 5 tokens at most
    if n < 4:
        return none, none  # only an equal set can be as like
    if len(common):
        at = np.minimum(np.searchsorted(common, s), len(common) - 1)
        hit = common[at] == s
    else:
        at, hit = np.zeros(n, np.int64), np.zeros(n, bool)
    rare = s[~hit]
    if len(rare) >= need:
        return rare[:need], none
    often, times = s[hit], count[at[hit]]
    order = np.lexsort((often, times))
    often, kind = often[order], np.where(times[order] >= triples, 3, 2)
    level, out = int(np.searchsorted(LEVELS, n, "right")) - 1, []
    for lv in (level, level + 1):
        parts = max(1, int(LEVELS[lv]) // 20)
        sub = (mix(often + np.uint64(lv)) % np.uint64(parts)).astype(np.int64) * 4 + kind
        held: dict[int, list[int]] = {}
        gain = len(rare)
        for i, key in enumerate(sub.tolist()):
            if gain >= need:
                break
            group = held.setdefault(key, [])
            group.append(i)
            gain += len(group) >= key % 4
        for key, group in held.items():
            k = key % 4
            if len(group) >= k:
                out.extend(_combined(often[group], k, lv * 4))
    return rare, np.unique(np.concatenate(out)) if out else none


def bit_map(s: np.ndarray) -> np.ndarray:
    """One bit for each token's hash: bits that another map lacks are tokens that the other set lacks.

    A map folds onto one of half the length by joining its halves.
    """
    size = MAP * 64
    while size * DENSE < len(s) * MAP * 64:
        size *= 2
    out = np.zeros(size, np.uint8)
    out[(mix(s) % np.uint64(size)).astype(np.int64)] = 1
    return np.packbits(out).view(np.int64)


def profile(docs: DataFrame, common, triples: int = TRIPLES) -> DataFrame:
    """doc_id, size of its set, node (a hash of the set, null if it is empty), signatures, bit map; a task gives those of equal sets once."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes = Words(WORDS)
        tokens, count = common.value
        seen: set[int] = set()
        kind = pa.list_(pa.int64())
        for batch in batches:
            n, node, one, more, bits = [], [], [], [], []
            for w in hashes(batch.column(1)):
                s = shingles(w)
                n.append(len(s))
                node.append(k := node_of(s) if len(s) else None)
                if k is None or k in seen:
                    one.append(None)
                    more.append(None)
                    bits.append(None)
                    continue
                if len(seen) >= 100_000:
                    seen.clear()
                seen.add(k)
                a, b = signatures(s, tokens, count, triples)
                one.append(a.view(np.int64))
                more.append(b.view(np.int64))
                bits.append(bit_map(s))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(n, pa.int64()), pa.array(node, pa.int64()), pa.array(one, kind), pa.array(more, kind), pa.array(bits, kind)], ["doc_id", "n", "node", "single", "joint", "bits"])

    return texts(docs).mapInArrow(trimmed(run), "doc_id long, n long, node long, single array<long>, joint array<long>, bits array<long>")


def _starred(rows: DataFrame, *by: str) -> DataFrame:
    """Rows that share by with another node, with the smallest node (lo), the one before (prev) and the number of rows (size)."""
    every = W.partitionBy(*by)
    ahead = every.orderBy("node")
    return rows.withColumn("lo", F.first("node").over(ahead)).withColumn("prev", F.lag("node").over(ahead)).withColumn("lo_n", F.first("n").over(ahead)).withColumn("prev_n", F.lag("n").over(ahead)).withColumn("hi", F.max("node").over(every)).withColumn("size", F.count("*").over(every)).where("lo <> hi")


def _pairs(starred: DataFrame) -> DataFrame:
    """Distinct pairs of star and chain whose sizes allow a link."""
    ends = F.array(F.struct(F.col("lo").alias("a"), F.col("lo_n").alias("na")), F.struct(F.col("prev").alias("a"), F.col("prev_n").alias("na")))
    return _fitting(starred.select(F.col("node").alias("b"), F.col("n").alias("nb"), F.explode(ends).alias("e")).select("e.a", "b", "e.na", "nb"))


def _fitting(pairs: DataFrame) -> DataFrame:
    return pairs.where("a < b and 5 * least(na, nb) >= 4 * greatest(na, nb)").select("a", "b").distinct()


def _sets(docs: DataFrame, pairs: DataFrame, reps: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """node, set of the nodes in pairs, and of a few others.

    Texts are read again through a filter of fixed size (1 MB), which passes every wanted one.
    """
    ids = pairs.select(F.col("a").alias("node")).union(pairs.select("b")).distinct().join(reps, "node").select(F.col("rep").alias("doc_id"))
    bit = F.pmod(F.xxhash64(F.col("doc_id")), F.lit(BITS))
    rows = ids.select(bit.alias("bit")).selectExpr("cast(bit div 32 as int) AS at", "shiftleft(1L, cast(bit % 32 AS int)) AS b").groupBy("at").agg(F.bit_or("b").alias("b")).collect()
    filled = np.zeros(BITS // 32, np.int64)
    for r in rows:
        filled[r.at] = r.b
    bits = docs.sparkSession.sparkContext.broadcast(filled)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        hashes, held = Words(WORDS), bits.value
        for batch in batches:
            at = batch.column(1).to_numpy(zero_copy_only=False)
            keep = pa.array(np.flatnonzero(held[at >> 5] >> (at & 31) & 1))
            sets = [s for s in map(shingles, hashes(batch.column(0).take(keep))) if len(s)]
            yield pa.RecordBatch.from_arrays([pa.array([node_of(s) for s in sets], pa.int64()), pa.array([s.view(np.int64) for s in sets], pa.list_(pa.int64()))], ["node", "set"])

    read = texts(docs).where("doc_id is not null").select("text", F.pmod(F.xxhash64(F.col("doc_id")), F.lit(BITS)).alias("bit"))
    return scratch.put(read.mapInArrow(trimmed(run), "node long, set array<long>"), f"{name}-sets")


def _near(x: str, y: str) -> str:
    """Whether two bit maps leave room for SHARED common tokens.  Short maps are compared in compiled code."""
    room = lambda x, y, lacks: f"{lacks(f'm{x}', f'm{y}')} <= n{x} - {SHARED} and {lacks(f'm{y}', f'm{x}')} <= n{y} - {SHARED}"
    short = lambda p, q: "(" + " + ".join(f"bit_count({p}[{i}] & ~{q}[{i}])" for i in range(MAP)) + ")"
    fold = lambda p, q: f"if(size({p}) > size({q}), zip_with(slice({p}, 1, size({p}) div 2), slice({p}, size({p}) div 2 + 1, size({p}) div 2), (s, t) -> s | t), {p})"
    long = lambda p, q: f"aggregate(zip_with({fold(p, q)}, {fold(q, p)}, (s, t) -> bit_count(s & ~t)), 0, (n, b) -> n + b)"
    return f"if(size(m{x}) = {MAP} and size(m{y}) = {MAP}, {room(x, y, short)}, {room(x, y, long)})"


def likely(pairs: DataFrame, maps: DataFrame) -> DataFrame:
    """a, b, na, nb of the pairs that bit maps cannot rule out."""
    side = lambda k: maps.toDF(k, f"n{k}", f"m{k}")
    return pairs.join(side("a"), "a").join(side("b"), "b").where(_near("a", "b")).select("a", "b", "na", "nb")


def links(docs: DataFrame, some: DataFrame, reps: DataFrame, scratch: Scratch, name: str) -> DataFrame:
    """Those of a, b, na, nb (a stored table) whose sets have 100 * intersection >= 80 * union, compared on their whole sets."""
    sets = _sets(docs, some, reps, scratch, name)
    both = F.size(F.array_intersect("sa", "sb"))
    met = some.join(sets.toDF("a", "sa"), "a").join(sets.toDF("b", "sb"), "b")
    return scratch.put(met.where(100 * both >= 80 * (F.col("na") + F.col("nb") - both)).select("a", "b"), f"{name}-links")


def join_documents(docs: DataFrame, least: int = LOCAL_LEAST, triples: int = TRIPLES) -> DataFrame:
    """doc_id, n_shingles and component_id of every document.  least and triples only shape the order of tokens and the signatures."""
    base, classes = classified(docs, least, triples)
    return base.select("doc_id", "n", "node").join(classes, "node", "left").select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"))


def classified(docs: DataFrame, least: int = LOCAL_LEAST, triples: int = TRIPLES) -> tuple[DataFrame, DataFrame]:
    """profile() of the documents; and of every node (an equal set of theirs) its class' smallest doc_id and the least node that has it."""
    spark = docs.sparkSession
    scratch = Scratch(spark)
    common = spark.sparkContext.broadcast(frequent(docs, least))
    base = scratch.put(profile(docs, common, triples), "profile")
    reps = base.where("node is not null").groupBy("node").agg(F.min("doc_id").alias("rep"))

    single = base.select("node", "n", F.explode("single").alias("sig"))
    joint = base.select("node", "n", F.explode("joint").alias("sig"), F.pmod(F.col("node"), F.lit(SALTS)).alias("salt"))
    met = scratch.put(_starred(single, "sig"), "met")
    # frequent tokens: stars within each part, then among the parts' smallest
    by_part = joint.groupBy("sig", "salt").agg(F.min(F.struct("node", "n")).alias("lo"), F.max("node").alias("hi"), F.count("*").alias("size"))
    spans = by_part.groupBy("sig").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"), F.sum("size").alias("size")).where("lo.node <> hi")
    stars = joint.select("sig", "node", "n").join(spans.select("sig", "lo.node", "lo.n", "size").toDF("sig", "lo", "lo_n", "size"), "sig")
    met2 = scratch.put(stars.select("sig", "node", "n", "lo", "lo_n", "size"), "met-joint")
    star2 = met2.select(F.col("lo").alias("a"), F.col("node").alias("b"), F.col("lo_n").alias("na"), F.col("n").alias("nb"))
    pairs = scratch.put(_pairs(met).unionByName(_fitting(star2)).distinct(), "pairs")
    maps = scratch.put(base.where("single is not null").groupBy("node").agg(F.first("n").alias("n"), F.first("bits").alias("bits")), "maps")
    linked = links(docs, scratch.put(likely(pairs, maps), "first-likely"), reps, scratch, "first")
    roots = components(linked, scratch, "first-cc")

    # Nodes that meet in a signature also share its smallest node, so that node's family holds all
    # pairs.  Star and chain are all pairs of up to three rows, a star alone those of two, so
    # only larger groups have pairs left.  Where their family still has several components, those are
    # compared in full: first by bit maps in the join itself, which lets only promising pairs out.
    member = met.where("size > 3").select("lo", "node").unionByName(met2.where("size > 2").select("lo", "node")).distinct()
    rows = member.join(roots, "node", "left").select("lo", "node", F.coalesce("root", "node").alias("root"))
    mixed = rows.groupBy("lo").agg(F.min("root").alias("r0"), F.max("root").alias("r1")).where("r0 <> r1").select("lo")
    left = rows.join(mixed, "lo", "left_semi")
    pieces = left.groupBy("lo").agg(F.ceil(F.count("*") / FAMILY).cast("int").alias("pieces"))
    dealt = scratch.put(left.join(pieces, "lo").join(maps, "node").select("lo", "node", "root", "n", "bits", "pieces"), "mixed")
    one = dealt.withColumn("piece", F.pmod(F.xxhash64("node"), F.col("pieces")).cast("int")).select("lo", "piece", "node", "root", "n", "bits").toDF("lo", "piece", "a", "ra", "na", "ma")
    other = dealt.withColumn("piece", F.explode(F.sequence(F.lit(0), F.col("pieces") - 1))).select("lo", "piece", "node", "root", "n", "bits").toDF("lo", "piece", "b", "rb", "nb", "mb")
    cross = one.join(other, ["lo", "piece"]).where(f"a < b and ra <> rb and 5 * least(na, nb) >= 4 * greatest(na, nb) and {_near('a', 'b')}")
    rest = scratch.put(cross.select("a", "b", "na", "nb").distinct().join(pairs, ["a", "b"], "left_anti"), "rest")
    if not rest.isEmpty():
        more = links(docs, rest, reps, scratch, "rest")
        if not more.isEmpty():
            roots = components(linked.unionByName(more), scratch, "all-cc")

    named = reps.join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    least = named.groupBy("root").agg(F.min(F.struct("rep", "node")).alias("first"))
    return base, named.join(least, "root").select("node", F.col("first.rep").alias("component_id"), F.col("first.node").alias("chosen"))


def keep_one(docs: DataFrame) -> DataFrame:
    """One row of each group of near duplicates (of the smallest doc_id, then of the least set), with all columns.

    Rows are judged by their sets, so rows of one doc_id with different texts are each kept or
    dropped for what they hold.  Rows without any word are kept, one for each doc_id; rows
    without doc_id stay.
    """
    base, classes = classified(docs.where("doc_id is not null"))
    texts(docs)
    at, names = docs.columns.index("text"), docs.columns
    key, doc = unused(docs, "_node", "_doc")
    kept = classes.where("node = chosen").select(F.col("component_id").alias(doc), F.col("node").alias(key))
    kept = kept.unionByName(base.where("node is null").select(F.col("doc_id").alias(doc), F.lit(0).cast("long").alias(key)).distinct())

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Each row with its set's node, made anew, so that the set itself tells rows of one doc_id apart; 0 without words."""
        hashes = Words(WORDS)
        for batch in batches:
            raw = pc.fill_null(batch.column(at), "").cast(pa.binary())
            node = pa.array([node_of(s) if len(s) else 0 for s in map(shingles, hashes(raw))], pa.int64())
            yield pa.RecordBatch.from_arrays([*batch.columns, node], [*names, key])

    rows = docs.where("doc_id is not null").mapInArrow(trimmed(run), StructType([*docs.schema.fields, StructField(key, LongType())]))
    one = rows.withColumn(doc, F.col("doc_id").cast("long")).join(kept, [doc, key], "left_semi").dropDuplicates([doc, key])
    return one.select(*names).unionByName(docs.where("doc_id is null").select(*names))


def op3_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return join_documents(table(spark, sf_dir, "documents"))


OP3_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (
  SELECT DISTINCT doc_id, array_to_string(w[i:i + least(len(w), 5) - 1], ' ') AS g
  FROM (SELECT doc_id, w, unnest(range(1, len(w) - least(len(w), 5) + 2)) AS i FROM w WHERE len(w) > 0)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY 1, 2),
l AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 80 * (x.n + y.n - k)),
r(doc_id, c) AS (SELECT doc_id, doc_id FROM w UNION SELECT l.b, r.c FROM r JOIN l ON l.a = r.doc_id WHERE r.c < l.b)
SELECT doc_id, coalesce(n.n, 0) AS n_shingles, min(c) AS component_id FROM r LEFT JOIN n USING (doc_id) GROUP BY 1, 2
"""
