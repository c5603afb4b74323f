"""Document fingerprints: a Merkle tree over sections, paragraphs and pieces of paragraphs.

A paragraph is a line.  A section ends at a blank line, or behind a paragraph whose digest says
so, hence an edit moves no borders but those near it.  A paragraph's pieces are its sentences,
cut after 96 bytes.  Every parent hashes its children, so equal roots mean equal texts, and two
trees differ only along the branches that lead to an edit.  The printed fingerprint carries the
tree, so likeness and the place of edits follow from two fingerprints alone: both come from one
descent, which leaves aside every branch that the other tree has too.

Edge cases: null and empty texts have a tree without leaves, and two of those are alike by 1;
rows without doc_id come before all others; rows of one doc_id follow one another by their text;
a lone document is its own successor; extra columns are ignored.
"""

from __future__ import annotations

import base64
import hashlib
import re
import struct
from collections import Counter
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table, texts

PIECE = re.compile(rb"[^.!?]{1,96}[.!?]*|[.!?]+")
SECTION_ENDS = 32  # of 256 first bytes of a paragraph's digest
_LEAF = struct.Struct(">QI")
NO_ID = -(1 << 63)


def tree(raw: bytes) -> list[list[tuple[bytes, list[tuple[int, int]]]]]:
    """Sections of paragraphs: the digest of each (over its leaves), and its leaves as hash and number of bytes."""
    sections, now = [], []
    for line in raw.split(b"\n") if raw else []:
        pieces = PIECE.findall(line)
        own = [hashlib.blake2b(p, digest_size=16).digest() for p in pieces]
        digest = hashlib.sha256(b"".join(own)).digest()
        leaves = [(int.from_bytes(h[:8], "big"), len(p)) for h, p in zip(own, pieces, strict=True)]
        leaves.append((0, 1))  # the line's end
        now.append((digest, leaves))
        if not line.strip() or digest[0] < SECTION_ENDS:
            sections.append(now)
            now = []
    return [*sections, now] if now else sections


def fingerprint(raw: bytes) -> str:
    """root:section[paragraph=leaves,...];section[...]"""
    sections = []
    for paragraphs in tree(raw):
        digest = hashlib.sha256(b"".join(p for p, _ in paragraphs)).digest()
        body = ",".join(f"{p[:8].hex()}={base64.b64encode(b''.join([_LEAF.pack(*x) for x in leaves])).decode()}" for p, leaves in paragraphs)
        sections.append((digest, body))
    root = hashlib.sha256(b"".join(d for d, _ in sections)).hexdigest()
    return root + ":" + ";".join(f"{d[:8].hex()}[{body}]" for d, body in sections)


def parse(fp: str) -> list[tuple[str, list[tuple[str, list[tuple[int, int]]]]]]:
    out = []
    for part in filter(None, fp.partition(":")[2].split(";")):
        digest, _, body = part[:-1].partition("[")
        out.append((digest, [(p, list(_LEAF.iter_unpack(base64.b64decode(x)))) for p, _, x in (y.partition("=") for y in body.split(","))]))
    return out


Tree = list[tuple[str, list[tuple[str, list[tuple[int, int]]]]]]


def size_of(t: Tree) -> int:
    return sum(n for _, paragraphs in t for _, leaves in paragraphs for _, n in leaves)


def apart(mine: list, theirs: list) -> tuple[list[int], list[int]]:
    """Places of the children, given with their digests first, that have no equal one on the other side (each is used up once)."""
    if [x[0] for x in mine] == [x[0] for x in theirs]:
        return [], []
    free = Counter(x[0] for x in theirs)
    left = []
    for i, x in enumerate(mine):
        if free[x[0]] > 0:
            free[x[0]] -= 1
        else:
            left.append(i)
    gone = Counter(x[0] for x in mine)
    right = []
    for j, x in enumerate(theirs):
        if gone[x[0]] > 0:
            gone[x[0]] -= 1
        else:
            right.append(j)
    return left, right


def descend(a: Tree, b: Tree) -> tuple[int, list[tuple[int, int]]]:
    """Bytes of a's leaves that b lacks, and the places (section, paragraph) of a that b lacks; equal branches are not entered."""
    sa, sb = apart(a, b)
    pa_, pb_ = [(p, (i, j), x) for i in sa for j, (p, x) in enumerate(a[i][1])], [(p, None, x) for i in sb for p, x in b[i][1]]
    la, lb = apart(pa_, pb_)
    leaves_a, leaves_b = [x for k in la for x in pa_[k][2]], [x for k in lb for x in pb_[k][2]]
    return sum(leaves_a[k][1] for k in apart(leaves_a, leaves_b)[0]), [pa_[k][1] for k in la]


def compare(a: Tree, b: Tree) -> tuple[float, list[tuple[int, int]]]:
    """Likeness (twice the bytes that both have over all, 0 to 1) and the places of a that b lacks."""
    total = size_of(a) + size_of(b)
    lacking, places = descend(a, b)
    return (2 * (size_of(a) - lacking) / total if total else 1.0), places


def likeness(a: str, b: str) -> float:
    return 1.0 if a[:64] == b[:64] else compare(parse(a), parse(b))[0]


def edits(a: str, b: str) -> list[tuple[int, int]]:
    """Places (section, paragraph) of a that b lacks; branches that b has are not descended."""
    return [] if a[:64] == b[:64] else compare(parse(a), parse(b))[1]


def with_next(docs: DataFrame) -> DataFrame:
    """block, tail, doc_id, text so that each block is a run of ascending ids, ended by a copy (tail) of the document that follows it.

    Blocks are cut at quantiles of the ids; there are as many as Spark has shuffle partitions.
    Texts are moved once, and one copy a block.
    """
    spark = docs.sparkSession
    parts = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    rows = texts(docs).withColumn("key", F.coalesce("doc_id", F.lit(NO_ID)))
    cuts = [k / parts for k in range(1, parts)]
    found = rows.agg(F.min("key").alias("low"), (F.percentile_approx("key", cuts, 10_000) if cuts else F.array().cast("array<long>")).alias("cuts")).first()
    first = NO_ID if found.low is None else found.low
    starts = sorted({c for c in found.cuts or [] if c > first})
    at = F.array(*[F.lit(c).cast("long") for c in starts]) if starts else F.array().cast("array<long>")
    block = F.size(F.filter(at, lambda c: c <= F.col("key")))
    own = F.struct(block.alias("block"), F.lit(False).alias("tail"))
    ends = F.when(F.array_contains(at, F.col("key")), F.array(F.struct((block - 1).alias("block"), F.lit(True).alias("tail"))))
    wraps = F.when(F.col("key") == first, F.array(F.struct(F.lit(len(starts)).alias("block"), F.lit(True).alias("tail"))))
    none = F.array().cast("array<struct<block:int,tail:boolean>>")
    placed = rows.select(F.explode(F.concat(F.array(own), F.coalesce(ends, none), F.coalesce(wraps, none))).alias("p"), "key", "doc_id", "text")
    placed = placed.select("p.block", "p.tail", "key", "doc_id", "text")
    return placed.repartitionById(len(starts) + 1, F.col("block")).sortWithinPartitions("block", "tail", "key", "text").drop("key")


def edited_text(text: str, following: str) -> str:
    """The text with its last half replaced by as much of the next document's beginning."""
    half = len(text) // 2
    return text[: len(text) - half] + following[:half]


OUT = pa.schema([("doc_id", pa.int64()), ("n_chars", pa.int64()), ("edited_sha256", pa.string()), ("fingerprint", pa.string()), ("edited_fingerprint", pa.string()), ("near_edited", pa.float64()), ("near_next", pa.float64()), ("n_edited", pa.int64()), ("first_edited", pa.string())])


def compare_edits(docs: DataFrame) -> DataFrame:
    """Fingerprints of every text and of its edited text, their likenesses, and how many paragraphs the edit took and the first (section:paragraph)."""

    def pair(doc, raw, mine, following, theirs):
        text = raw.decode("utf-8", "replace")
        edited = edited_text(text, following.decode("utf-8", "replace")).encode()
        fp = fingerprint(edited)
        near, places = (1.0, []) if fp[:64] == mine[0][:64] else compare(mine[1], parse(fp))
        return doc, len(text), hashlib.sha256(edited).hexdigest(), mine[0], fp, near, 1.0 if mine[0][:64] == theirs[0][:64] else compare(mine[1], theirs[1])[0], len(places), ":".join(map(str, places[0])) if places else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last = None
        for batch in batches:
            out = []
            for block, tail, doc, raw in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                fp = fingerprint(raw)
                own = fp, parse(fp)
                if last is not None and last[0] == block and not last[1]:
                    out.append(pair(last[2], last[3], last[4], raw, own))
                last = block, tail, doc, raw, own
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in out], f.type) for i, f in enumerate(OUT)], schema=OUT)

    return with_next(docs).mapInArrow(run, "doc_id long, n_chars long, edited_sha256 string, fingerprint string, edited_fingerprint string, near_edited double, near_next double, n_edited long, first_edited string")


def op1_fingerprint(spark: SparkSession, sf_dir: str) -> DataFrame:
    return compare_edits(table(spark, sf_dir, "documents"))
