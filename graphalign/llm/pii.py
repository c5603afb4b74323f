"""Personal data: fixed patterns as seeds, then bootstrapped contextual extraction.

Seeds are the matches of four fixed patterns, and values behind assignment words such as
"token =".  The words and punctuation before a value, with the value's shape, are its lexical
pattern.  A graph of patterns and values is scored in rounds: a pattern is as trustworthy as
its values are, a value as the patterns that it stands in; trusted patterns add unseen values.
Only DataFrame functions run.

Edge cases: a null or empty text has no spans; equal rows get equal results and stay as often
as they come; places count code points; matches that fail their check are dropped, without a
second try inside them; extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, spread_join, table, unused

#: The kinds of base spans in their order, and their patterns.  They match what
#: the plain patterns match; possessive loops and the look-behind only spare retries that fail.
BASE = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9]){15,}+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
KINDS = (*BASE, "secret")
#: Words that make the value behind them a seed, with "=" or ":" between.
SEED_WORDS = ("token", "secret", "password", "passwd", "apikey", "key", "auth", "credential")
MENTION = r"(?<![A-Za-z0-9_-])[A-Za-z_-]*+[0-9][A-Za-z0-9_-]{6,}+"
SPAN = "array<struct<kind:string,start:int,end:int,value:string,cue:string>>"
SUPPORT, TRUST, ROUNDS = 5, 0.8, 2


def located(text: Column, pattern: str, kind: str) -> Column:
    """All matches with their place and the end of what stands before them: the gaps between matches give the offsets."""
    gaps, hits = F.split(text, pattern, -1), F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    nothing = F.struct(F.lit(0).alias("at"), F.array().cast(SPAN).alias("out"))

    def step(acc, pair):
        start = acc["at"] + F.length(pair["gap"])
        end = start + F.length(pair["hit"])
        tail = pair["gap"].substr(F.greatest(F.lit(1), F.length(pair["gap"]) - 39), F.lit(40))
        cue = F.concat(F.lower(F.regexp_extract(tail, r"([A-Za-z]+)[^A-Za-z0-9]{0,4}$", 1)), F.translate(F.regexp_extract(tail, r"([^A-Za-z0-9]{0,4})$", 1), " \n\t\"'", ""))
        one = F.struct(F.lit(kind).alias("kind"), start.alias("start"), end.alias("end"), pair["hit"].alias("value"), cue.alias("cue"))
        return F.struct(end.alias("at"), F.concat(acc["out"], F.array(one)).alias("out"))

    pairs = F.arrays_zip(F.slice(gaps, 1, F.size(hits)).alias("gap"), hits.alias("hit"))
    return F.aggregate(pairs, nothing, step, lambda acc: acc["out"])


def digits(value: Column) -> Column:
    return F.regexp_replace(value, "[^0-9]", "")


def luhn(number: Column) -> Column:
    """Whether a string of digits passes the Luhn check."""
    each = F.transform(F.split(F.reverse(number), ""), lambda c, i: c.cast("int") * (1 + i % 2))
    total = F.aggregate(each, F.lit(0), lambda n, x: n + F.when(x > 9, x - 9).otherwise(x))
    return total % 10 == 0


def holds(kind: str, value: Column) -> Column:
    if kind == "ip":
        return F.forall(F.split(value, r"\."), lambda p: (F.length(s := F.ltrim(p, F.lit("0"))) <= 3) & (F.coalesce(s.try_cast("int"), F.lit(0)) <= 255))
    n = F.length(digits(value))
    if kind == "card":
        return n.between(16, 19) & luhn(digits(value))
    return n.between(8, 15) if kind == "phone" else F.lit(True)


def base_spans(text: Column) -> Column:
    """Valid matches of the fixed patterns, by kind and place.  A cheap test spares most texts the search."""
    may = {"email": text.contains("@"), "ip": text.rlike(r"[0-9]\.[0-9]"), "card": text.rlike(r"[0-9](?:[\x20-]?[0-9]){15}"), "phone": text.rlike(r"\+[0-9]")}
    none = F.array().cast(SPAN)
    valid = lambda k, p: F.filter(located(text, p, k), lambda s: holds(k, s["value"]))
    return F.concat(*[F.when(may[k], valid(k, p)).otherwise(none) for k, p in BASE.items()])


def shape(value: Column) -> Column:
    """Which classes of characters a value has, and its length."""
    has = lambda p, name: F.when(value.rlike(p), F.lit(name)).otherwise(F.lit(""))
    return F.concat(has("[0-9]", "9"), has("[a-z]", "a"), has("[A-Z]", "A"), has("[^A-Za-z0-9]", "_"), F.lit(":"), F.length(value))


def apart(span: Column, others: Column) -> Column:
    return ~F.exists(others, lambda o: (o["start"] < span["end"]) & (span["start"] < o["end"]))


def marked(docs: DataFrame) -> DataFrame:
    """A row for each document without its text: a key (doc_id and the text's hash), base spans, other mentions."""
    text = F.coalesce(F.col("text"), F.lit(""))
    read = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.xxhash64(text).alias("text_key"), base_spans(text).alias("base"), F.when(text.rlike("[0-9]"), located(text, MENTION, "mention")).otherwise(F.array().cast(SPAN)).alias("mentions"))
    return read.withColumn("mentions", F.filter("mentions", lambda m: apart(m, F.col("base"))))


def bootstrap(rows: DataFrame, rounds: int = ROUNDS, support: int = SUPPORT, trust: float = TRUST) -> DataFrame:
    """Mentions of marked() documents that trusted patterns give a kind: doc_id, text_key, kind, start, end.

    Sums by pattern and by value are made before the shuffle, so a common pattern or value
    costs one row a task; joins on them deal each to several tasks.
    """
    scratch = Scratch(rows.sparkSession)
    every = rows.select("doc_id", "text_key", F.explode(F.concat("base", "mentions")).alias("s")).select("doc_id", "text_key", "s.*")
    word = F.regexp_extract("cue", "^([a-z]+)[=:]", 1)
    seed = F.when(F.col("kind") != "mention", F.col("kind")).when(word.isin(*SEED_WORDS) & (F.length("value") >= 16), "secret")
    every = every.select("doc_id", "text_key", "start", "end", F.sha2("value", 256).alias("value"), F.concat_ws("|", "cue", shape(F.col("value"))).alias("pattern"), F.length("cue").alias("cued"), seed.alias("seed"))
    edges = scratch.put(every.where("cued > 0").groupBy("pattern", "value").agg(F.max("seed").alias("seed")), "edges")
    sizes = edges.groupBy("pattern").agg(F.count("*").alias("n")).where(F.col("n") >= support)
    values = edges.where("seed is not null").groupBy("value").agg(F.max("seed").alias("kind")).withColumn("conf", F.lit(1.0))
    for _ in range(rounds):
        good = spread_join(edges, values, "value").groupBy("pattern", "kind").agg(F.sum("conf").alias("pos")).join(sizes, "pattern")
        good = good.withColumn("conf", F.least(F.lit(0.999), F.col("pos") / F.col("n"))).where(F.col("conf") >= trust)
        new = spread_join(edges.where("seed is null").select("pattern", "value"), good.select("pattern", "kind", "conf"), "pattern")
        new = new.groupBy("value", "kind").agg((1 - F.exp(F.sum(F.log(1 - F.col("conf"))))).alias("conf")).where(F.col("conf") >= trust)
        best = new.groupBy("value").agg(F.max(F.struct("conf", "kind")).alias("b")).select("value", "b.kind", "b.conf")
        values = edges.where("seed is not null").groupBy("value").agg(F.max("seed").alias("kind")).withColumn("conf", F.lit(1.0)).unionByName(best)
    named = values.groupBy("value").agg(F.max(F.struct("conf", "kind")).alias("b")).select("value", F.col("b.kind").alias("kind"))
    others = rows.select("doc_id", "text_key", F.explode("mentions").alias("s")).select("doc_id", "text_key", F.col("s.start").alias("start"), F.col("s.end").alias("end"), F.sha2("s.value", 256).alias("value"))
    return spread_join(others, named, "value").select("doc_id", "text_key", "kind", "start", "end")


def by_document(found: DataFrame) -> DataFrame:
    """The found spans of each document in one row; as many as the text has at most."""
    one = F.struct("kind", "start", "end")
    return found.groupBy("doc_id", "text_key").agg(F.collect_set(one).alias("found"))


def _joined(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def _ordered(spans: Column) -> Column:
    rank = F.array(*[F.lit(k) for k in KINDS])
    keyed = F.transform(spans, lambda s: F.struct(F.array_position(rank, s["kind"]).alias("rank"), s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind")))
    return F.array_sort(keyed)


def detect(docs: DataFrame) -> DataFrame:
    rows = Scratch(docs.sparkSession).put(marked(docs), "marked")
    return rows.drop("mentions").join(by_document(bootstrap(rows)), ["doc_id", "text_key"], "left")


def op8_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    plain = F.transform("base", lambda s: F.struct(s["kind"].alias("kind"), s["start"].alias("start"), s["end"].alias("end")))
    every = F.concat(plain, F.coalesce("found", F.array().cast("array<struct<kind:string,start:int,end:int>>")))
    count = lambda k: F.size(F.filter("base", lambda s: s["kind"] == k)).cast("long").alias(f"n_{k}")
    return detect(table(spark, sf_dir, "documents")).select("doc_id", *map(count, BASE), F.sha2(_joined(plain), 256).alias("base_sha256"), _joined(_ordered(every)).alias("spans"))


def redact(docs: DataFrame) -> DataFrame:
    """The documents with every span replaced by its kind in angle brackets; all columns stay."""
    rows = Scratch(docs.sparkSession).put(marked(docs), "marked")
    doc, key, more, every = unused(docs, "_doc", "_key", "_found", "_spans")
    found = by_document(bootstrap(rows)).select(F.col("doc_id").alias(doc), F.col("text_key").alias(key), F.col("found").alias(more))
    text = F.coalesce(F.col("text"), F.lit(""))
    base = F.transform(base_spans(text), lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind")))
    added = F.transform(F.col(more), lambda s: F.struct(s["start"].alias("start"), s["end"].alias("end"), s["kind"].alias("kind")))
    spans = F.array_sort(F.concat(base, F.coalesce(added, F.array().cast("array<struct<start:int,end:int,kind:string>>"))))

    def step(acc, s):
        ahead = s["start"] >= acc["at"]
        piece = F.concat(acc["out"], text.substr(acc["at"] + 1, s["start"] - acc["at"]), F.lit("<"), F.upper(s["kind"]), F.lit(">"))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.when(ahead, piece).otherwise(acc["out"]).alias("out"))

    start = F.struct(F.lit(0).alias("at"), F.lit("").alias("out"))
    whole = F.aggregate(spans, start, step, lambda acc: F.concat(acc["out"], text.substr(acc["at"] + 1, F.length(text))))
    joined = docs.join(found, (F.col("doc_id").cast("long") == F.col(doc)) & (F.xxhash64(text) == F.col(key)), "left")
    changed = joined.withColumn(every, spans).withColumn("text", F.when(F.size(every) > 0, whole).otherwise(F.col("text")))
    return changed.select(*docs.columns)
