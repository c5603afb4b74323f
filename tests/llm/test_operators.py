"""Every operator against brute force, the library, held-out labels or a round trip, on odd and on given rows."""

import hashlib
import math
import os
import re
import zlib
from collections import Counter

import numpy as np
import pytest

from graphalign.llm import common, components, decontaminate, fingerprint, gru_lm, jaccard_join, pii, quality, sentencepiece_bpe, sharding, toxicity, url_filter

ODD = [
    (1, "One two three four five six seven. Idiot!\n\nPar two, with é and \U0001f600."),
    (2, None), (3, ""), (4, "   \n\t "), (None, "no id at all"),
    (5, "same text twice " * 20), (6, "same text twice " * 20), (6, "same text twice " * 20),
    (7, "x" * 60_000), (8, "long words again " * 8_000), (9, "a\x00b \u2581 \u3000 c\u00a0d"), (10, "tail"),
]


@pytest.fixture(scope="module")
def odd(spark):
    rows = [(i, t, "en", None, len(t or ""), 0.5, 1) for i, t in ODD]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, score double, block int")


@pytest.fixture(scope="module")
def none(spark, odd):
    return spark.createDataFrame([], odd.schema)


@pytest.fixture(scope="module")
def docs(spark, smallest):
    return spark.read.parquet(f"{smallest}/documents.parquet")


def rows_of(df):
    return [(r.doc_id, r.text) for r in df.select("doc_id", "text").collect()]


def words5(t):
    return (t or "").encode().lower().split()


def test_words_are_hashed_alike_everywhere():
    import pyarrow as pa

    texts = [(t or "").encode() for _, t in ODD]
    got = common.Words(jaccard_join.WORDS)(pa.array(texts, pa.binary()))
    assert [len(g) for g in got] == [len(t.lower().split()) for t in texts]
    seen: dict[bytes, int] = {}
    for t, g in zip(texts, got, strict=True):
        for w, h in zip(t.lower().split(), g.tolist(), strict=True):
            assert seen.setdefault(w, h) == h
    assert len(set(seen.values())) == len(seen)
    cut = common.Words(jaccard_join.WORDS)
    cut.SEGMENT = 50
    assert [g.tolist() for g in cut(pa.array(texts, pa.binary()))] == [g.tolist() for g in got]


def check_fingerprints(df):
    rows = sorted(rows_of(df), key=lambda r: (r[0] is not None, r[0] or 0, (r[1] or "").encode()))
    got = sorted(fingerprint.compare_edits(df).collect(), key=lambda r: (r.doc_id is not None, r.doc_id or 0, r.n_chars))
    assert len(got) == len(rows)
    wanted = []
    for k, (i, t) in enumerate(rows):
        t, n = t or "", rows[(k + 1) % len(rows)][1] or ""
        half = len(t) // 2
        e = t[: len(t) - half] + n[:half]
        fp, fe, fn = (fingerprint.fingerprint(x.encode()) for x in (t, e, n))
        wanted.append((i, len(t), hashlib.sha256(e.encode()).hexdigest(), fp, fe, fingerprint.likeness(fp, fe), fingerprint.likeness(fp, fn)))
    key = lambda r: (r[0] is not None, r[0] or 0, r[1], r[2])
    for a, b in zip(sorted(map(tuple, got), key=key), sorted(wanted, key=key), strict=True):
        assert a[:5] == b[:5] and a[5:7] == pytest.approx(b[5:])
        places = fingerprint.edits(a[3], a[4])
        assert a[7:] == (len(places), ":".join(map(str, places[0])) if places else None)


def test_fingerprints(odd, none, docs):
    check_fingerprints(odd)
    check_fingerprints(docs)
    assert fingerprint.compare_edits(none).count() == 0


def test_fingerprint_locates_edits():
    text = "\n".join(f"Paragraph {i} says this. And that, {i * 7}." for i in range(40))
    changed = text.replace("Paragraph 17 says", "Paragraph 17 said")
    a, b = fingerprint.fingerprint(text.encode()), fingerprint.fingerprint(changed.encode())
    places = fingerprint.edits(a, b)
    sections = fingerprint.tree(text.encode())
    at = [sum(len(s) for s in sections[:i]) + j for i, j in places]
    assert at == [17] and fingerprint.edits(a, a) == []
    assert 0.9 < fingerprint.likeness(a, b) < 1 == fingerprint.likeness(a, a)


def test_toxicity_finds_unseen_misspellings(spark, odd, none):
    rng = np.random.default_rng(2)
    calm = ["river", "table", "window", "garden", "paper", "music", "number", "letter", "mountain", "summer", "winter", "morning"]
    bad = ["idiot", "moron", "stupid"]
    rows = []
    for k in range(400):
        ws = list(rng.choice(calm, 40))
        if k % 4 == 0:
            for j in rng.choice(40, 3, False):
                ws[j] = str(rng.choice(bad))
        rows.append((" ".join(ws).encode(), int(k % 4 == 0)))
    model = toxicity.train(rows)
    text = " ".join(calm)
    assert model.score(f"{text} idiot".encode()) > 0.5 > model.score(text.encode())
    assert model.score(f"{text} idioot moronn".encode()) > 0.5
    assert model.score((f"{text} " * 500 + "stupid").encode()) > 0.5
    got = {r.doc_id: r.score for r in toxicity.score(odd, model).collect()}
    assert all(0 <= s <= 1 for s in got.values()) and got[2] == got[3] == got[4]
    assert toxicity.score(none, model).count() == 0
    assert toxicity.train([]).score(b"x") == 0.5 and toxicity.train([(b"a", 0)]).score(b"x") < 0.01


def test_toxicity_query_keeps_to_its_rows(spark, smallest, docs):
    got = toxicity.op2_toxicity(spark, smallest).collect()
    assert len(got) == docs.count()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) and r.predicted == int(r.score >= 0.5) for r in got)


def brute_components(rows):
    sets = []
    for _, t in rows:
        w = words5(t)
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    label = list(range(len(rows)))

    def root(i):
        while label[i] != i:
            i = label[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j]:
                k = len(sets[i] & sets[j])
                if 100 * k >= 80 * (len(sets[i]) + len(sets[j]) - k):
                    label[max(root(i), root(j))] = min(root(i), root(j))
    least = {}
    for i, (d, _) in enumerate(rows):
        if d is not None:
            least[root(i)] = min(d, least.get(root(i), d))
    return Counter((d, len(sets[i]), least.get(root(i))) for i, (d, _) in enumerate(rows))


def near_copies(seed=3):
    """Groups of near copies around and below the threshold, on a passage that many documents share."""
    rng = np.random.default_rng(seed)
    word = lambda: "".join(rng.choice(list("abcdefgh"), 5))
    passage, out, k = [word() for _ in range(40)], [], 0
    for size, length, edits in ((40, 60, 2), (30, 150, 5), (12, 9, 1), (25, 120, 9)):
        base = [word() for _ in range(length)]
        for _ in range(size):
            w = list(base)
            for j in rng.choice(length, int(rng.integers(0, edits + 1)), False):
                w[j] = word()
            out.append((k := k + 1, " ".join(w)))
    for _ in range(60):
        out.append((k := k + 1, " ".join([word() for _ in range(int(rng.integers(0, 60)))] + passage)))
    out += [(1000 + i, out[i][1]) for i in range(20)] + [(2000 + i, "one two three four five six"[: 4 * i]) for i in range(8)]
    return out


@pytest.mark.parametrize("least", [None, 1])
def test_jaccard_join_equals_brute_force(spark, odd, none, monkeypatch, least):
    how = {"least": least, "triples": 20} if least else {}  # every token counts as frequent, in pairs and threes
    monkeypatch.setattr(jaccard_join, "FAMILY", 7)  # families in several pieces
    rows = near_copies()
    df = spark.createDataFrame(rows, "doc_id long, text string").repartition(3)
    assert Counter(map(tuple, jaccard_join.join_documents(df, **how).collect())) == brute_components(rows)
    if not least:
        assert Counter(map(tuple, jaccard_join.join_documents(odd).collect())) == brute_components(ODD)
        assert jaccard_join.join_documents(none).count() == 0
        kept = jaccard_join.keep_one(odd).collect()
        assert sorted((r.doc_id or 0) for r in kept) == [0, 1, 2, 3, 4, 5, 7, 8, 9, 10] and kept[0].asDict().keys() == set(odd.columns)


def test_signatures_meet_for_every_link():
    rng = np.random.default_rng(5)
    common_tokens = np.unique(rng.integers(1, 1 << 62, 3_000).astype(np.uint64))
    count = rng.integers(5, 3_000, len(common_tokens))
    for _ in range(150):
        n = int(rng.integers(4, 300))
        rare = int(rng.integers(0, max(1, n // 4)))
        s = np.unique(np.r_[rng.choice(common_tokens, n - rare, False), rng.integers(1, 1 << 62, rare).astype(np.uint64)])
        drop = len(s) // 9 if len(s) >= 9 else 0
        t = np.unique(np.r_[np.delete(s, rng.choice(len(s), drop, False)), rng.integers(1, 1 << 62, drop).astype(np.uint64)])
        k = len(np.intersect1d(s, t))
        if 100 * k < 80 * (len(s) + len(t) - k):
            continue
        a, b = (np.concatenate(jaccard_join.signatures(x, common_tokens, count)) for x in (s, t))
        assert len(np.intersect1d(a, b)) or np.array_equal(s, t)


def test_components_of_paths_stars_and_rings(spark):
    rng = np.random.default_rng(1)
    links = [(i, i + 1) for i in range(40)] + [(100, 100 + i) for i in range(1, 60)] + [(200 + i, 200 + (i + 1) % 9) for i in range(9)]
    links = [(int(a), int(b)) if rng.random() < 0.5 else (int(b), int(a)) for a, b in links]
    got = {r.node: r.root for r in components.components(spark.createDataFrame(links, "a long, b long"), common.Scratch(spark)).collect()}
    assert got == {i: 0 for i in range(41)} | {100 + i: 100 for i in range(60)} | {200 + i: 200 for i in range(9)}
    assert components.components(spark.createDataFrame([], "a long, b long"), common.Scratch(spark)).count() == 0


def test_language_model_base_scores_and_gain(spark, docs, odd, none):
    for df in (docs, odd):
        rows = rows_of(df)
        train = [t for d, t in rows if d is not None and zlib.crc32(str(d).encode()) % 7 != 2]
        c = Counter(w for t in train for w in [*words5(t), None])
        n, v = sum(c.values()), len(c)
        got = gru_lm.score_documents(df, df.where(gru_lm.trained_on(df.doc_id))).collect()
        assert len(got) == len(rows)
        want = sorted((d or -1, len(w), sum(c[x] > 0 for x in w), n, sum(math.log10((c[x] + 1) / (n + v + 1)) for x in w)) for d, w in ((d, [*words5(t), None]) for d, t in rows))
        have = sorted((r.doc_id or -1, r.n_tokens, r.n_known, r.train_tokens, r.base_score) for r in got)
        for a, b in zip(have, want, strict=True):
            assert a[:4] == b[:4] and a[4] == pytest.approx(b[4], rel=1e-9)
        if df is docs:
            assert sum(r.score for r in got) > sum(r.base_score for r in got)
    assert gru_lm.score_documents(none, none).count() == 0


def test_language_model_learns_from_every_training_document(spark, monkeypatch):
    import pyspark.sql.functions as F

    ids = spark.range(2_200).withColumnRenamed("id", "doc_id").where(gru_lm.trained_on(F.col("doc_id"))).orderBy(F.xxhash64("doc_id"), "doc_id").collect()
    rng, words = np.random.default_rng(5), [f"w{k}" for k in range(12)]
    # the 800 ids of the smallest hashes have words in any order, all others run through them in turn
    rows = [(r.doc_id, " ".join(rng.choice(words, 24) if k < 800 else np.roll(words * 2, -(k % 12)))) for k, r in enumerate(ids)]
    held = [(10_000 + k, " ".join(np.roll(words * 2, -k))) for k in range(12)]
    train, docs = (spark.createDataFrame(x, "doc_id long, text string").coalesce(2) for x in (rows, held))
    got = gru_lm.score_documents(docs, train).collect()
    assert all(r.score > r.base_score + 0.1 * r.n_tokens for r in got)
    voc = gru_lm.Vocabulary.of([(k + 1, 9) for k in range(30)], 270, 30)
    n = sum(len(t.split()) + 1 for _, t in rows)
    for few in (gru_lm.FEW, 1):  # every round takes all, or its share; no token is left out
        monkeypatch.setattr(gru_lm, "FEW", few)
        assert gru_lm.learned(train, spark.sparkContext.broadcast(voc), n)[1] == n * (gru_lm.ROUNDS if few > 1 else 1)
    assert gru_lm.outputs_of(10**10) > gru_lm.outputs_of(10**8) > gru_lm.outputs_of(10**6)


def test_network_is_a_distribution_and_its_gradient_is_right():
    v = gru_lm.Vocabulary.of([(i + 1, 50 - i) for i in range(30)], sum(50 - i for i in range(30)), 30)
    v.outputs, net = 30, gru_lm.Network(v)
    for k in net.p:
        net.p[k] = net.p[k].astype(np.float64)
    hs = np.random.default_rng(0).normal(size=(1, gru_lm.HIDDEN))
    lp = [net.log_prob(hs, np.array([y]))[0][0] for y in range(31)]
    assert np.exp(lp).sum() == pytest.approx(1, abs=1e-9)
    rng = np.random.default_rng(3)
    x, y, keep = rng.integers(0, 32, (5, 3)), rng.integers(0, 31, (5, 3)), np.ones((5, 3))
    keep[0], keep[2, 1] = 0, 0

    def loss():
        hs, _ = net.run(x, keep, np.zeros((3, gru_lm.HIDDEN)))
        return -net.log_prob(hs.reshape(-1, gru_lm.HIDDEN).astype(np.float64), y.ravel())[0].mean()

    grad, saved = {k: np.zeros_like(w) for k, w in net.p.items()}, []
    hs, _ = net.run(x, keep, np.zeros((3, gru_lm.HIDDEN)), saved)
    _, dh = net.log_prob(hs.reshape(-1, gru_lm.HIDDEN).astype(np.float64), y.ravel(), grad)
    net.back(x, keep, saved, dh.reshape(5, 3, -1), grad)
    for k in ("wh", "wx", "b", "wc", "ww", "e"):
        i = tuple(int(rng.integers(0, s)) for s in net.p[k].shape) if k != "e" else (int(x[1, 0]), 0)
        old = net.p[k][i]
        net.p[k][i] = old + 1e-3
        up = loss()
        net.p[k][i] = old - 1e-3
        down = loss()
        net.p[k][i] = old
        assert (up - down) / 2e-3 == pytest.approx(grad[k][i], rel=0.05, abs=2e-4)


def test_state_crosses_windows(monkeypatch):
    v = gru_lm.Vocabulary.of([(i + 1, 50 - i) for i in range(30)], 1065, 30)
    net = gru_lm.train(v, [np.arange(20, dtype=np.int32) % 7 for _ in range(10)], 1)
    docs = [np.random.default_rng(k).integers(0, 31, 5 + 37 * k).astype(np.int32) for k in range(6)]
    whole = gru_lm.log_likelihoods(net, docs)
    monkeypatch.setattr(gru_lm, "WINDOW", 3)
    assert np.allclose(gru_lm.log_likelihoods(net, docs), whole, rtol=1e-4)
    assert np.allclose([gru_lm.log_likelihoods(net, [d])[0] for d in docs], whole, rtol=1e-4)


def brute_hits(text, items):
    split = lambda t: re.findall(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").encode().translate(bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))))
    w, hit, found = split(text), set(), set()
    for i, t in items:
        x = split(t)
        n = min(10, len(x))
        for a in range(len(x) - n + 1 if n else 0):
            for k in range(len(w) - n + 1):
                if w[k : k + n] == x[a : a + n]:
                    hit.update(range(k, k + n))
                    found.add(i)
    return len(w), len(hit), found


def test_decontamination_equals_brute_force(spark, odd, none):
    rng = np.random.default_rng(8)
    word = lambda: "".join(rng.choice(list("abc"), 2))
    items = [(i, " ".join(word() for _ in range(int(n)))) for i, n in enumerate((9, 10, 11, 14, 30, 3, 1, 0, 25))] + [(20, None), (21, "der " * 15)]
    rows = [(100 + k, " ".join(word() for _ in range(30)) + " " + " ".join(items[k % 9][1].split()[k % 4 : 12 + k % 5]).upper() + "! " + word()) for k in range(40)] + [(200, "der, " * 60)]
    item_df = spark.createDataFrame(items, "item_id long, text string")
    df = spark.createDataFrame(rows + ODD[:6], "doc_id long, text string")
    for most in (10_000, 60):  # one block, and several
        got = sorted((r.doc_id or 0, r.n_words, sum(s.end - s.start for s in r.spans), tuple(sorted(r["items"]))) for r in decontaminate.find_hits(df, item_df, most).collect())
        want = sorted((d or 0, n, h, tuple(sorted(f))) for d, (n, h, f) in ((d, brute_hits(t, items)) for d, t in rows + ODD[:6]))
        assert got == want
        kept = {r.doc_id or 0 for r in decontaminate.keep_clean(df, item_df, most).collect()}
        assert kept == {w[0] for w in want if not w[2]}
    assert decontaminate.find_hits(none, item_df).count() == 0
    assert decontaminate.find_hits(odd, item_df.limit(0)).where("size(spans) > 0").count() == 0


@pytest.mark.skipif(not os.path.exists(sentencepiece_bpe.default_model()), reason="no vocabulary")
def test_sentencepiece_equals_the_library(spark, odd, none, docs):
    import sentencepiece

    model = sentencepiece_bpe.default_model()
    sp, own = sentencepiece.SentencePieceProcessor(model_file=model), sentencepiece_bpe.Agenda.from_model(model)
    texts = [t or "" for _, t in rows_of(docs)[:60] + ODD] + ["", " ", "  two  spaces ", "▁", "▁▁ ▁x", "<s>", "é\u0301\u200b", "日本語テキスト", "\t\n\r", "a" * 3000]
    for t in texts:
        ids = sp.encode(t)
        assert own.encode(t) == ids and own.decode(ids) == sp.decode(ids)
    got = sentencepiece_bpe.encode_decode(odd, model, check_every=1).collect()
    assert len(got) == len(ODD) and all(r.checked for r in got)
    assert sorted(r.n_tokens for r in got) == sorted(len(sp.encode(t or "")) for _, t in ODD)
    assert sentencepiece_bpe.encode_decode(none, model).count() == 0


def test_quality_on_held_out_rows(spark, none):
    rng = np.random.default_rng(6)
    word = lambda: "".join(rng.choice(list("abcdefghij"), int(rng.integers(2, 8))))
    rows, labels = [], []
    for k in range(500):
        w = [word() for _ in range(60)]
        good = k % 3 > 0
        text = ". ".join(" ".join(w[i : i + 9]).capitalize() for i in range(0, 60, 9)) if good else [" | ".join(w), "### ".join(w), " ".join(x for x in w[:5] for _ in range(12)), " ".join(w).upper() + "!!"][k // 3 % 4]
        rows.append((k, text, "en", f"src{k % 5}"))
        if k % 2 or k % 5 == 0:
            labels.append((k, int(good)))
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    lab = spark.createDataFrame(labels, "doc_id long, quality int")
    model = quality.learn(df, lab)
    got = {r.doc_id: r.keep for r in quality.score(df, model).collect()}
    held = [k for k, _ in labels if zlib.crc32(str(k).encode()) % 5 == 0]
    assert np.mean([got[k] == (k % 3 > 0) for k in held]) > 0.95
    assert np.mean([got[k] == (k % 3 > 0) for k in got]) > 0.95
    kept = quality.keep_good(df, lab)
    assert kept.columns == df.columns and {r.doc_id for r in kept.collect()} == {k for k, keep in got.items() if keep}
    assert quality.score(none, model).count() == 0
    assert quality.learn(none, lab.limit(0)).log_odds((np.zeros((1, quality.CONTENT)), np.zeros((1, quality.META))))[2].shape == (1,)


def test_quality_scores_odd_rows(spark, odd):
    model = quality.learn(odd, spark.createDataFrame([(1, 1), (8, 0), (5, None)], "doc_id long, quality int"))
    assert quality.score(odd, model).count() == len(ODD)


PLAIN = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)",
    "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}


def plain_spans(t):
    def ok(k, x):
        d = re.sub("[^0-9]", "", x)
        if k == "ip":
            return all(int(p) <= 255 for p in x.split("."))
        if k == "card":
            return 16 <= len(d) <= 19 and sum((y := int(c) * (1 + i % 2)) - 9 * (y > 9) for i, c in enumerate(reversed(d))) % 10 == 0
        return k == "email" or 8 <= len(d) <= 15

    return [f"{k}:{m.start()}:{m.end()}" for k, p in PLAIN.items() for m in re.finditer(p, t or "") if ok(k, m[0])] if t is not None else []


def test_personal_data_equals_the_plain_patterns(spark, odd, none, docs):
    rng = np.random.default_rng(7)
    alphabet = list("0123456789 .-+()@ab_%\U0001f600é") + ["4111 1111 1111 1111", "a@b.co", "10.0.0.1", "+1 (555) 123-4567", "00255"]
    rows = [(k, "".join(rng.choice(alphabet, int(rng.integers(0, 60))))) for k in range(400)] + [(900, "7" * 30_000), (901, "a." * 3_000 + "@x.y"), (902, "+" * 500 + "1 2345678")]
    for df, want in ((spark.createDataFrame(rows, "doc_id long, text string"), rows), (odd, ODD), (docs, rows_of(docs))):
        got = Counter((r.doc_id, tuple(f"{s.kind}:{s.start}:{s.end}" for s in r.base)) for r in pii.marked(df).collect())
        assert got == Counter((d, tuple(plain_spans(t))) for d, t in want)
    assert pii.detect(none).count() == 0 and pii.redact(none).count() == 0


def test_personal_data_is_bootstrapped(spark):
    rng = np.random.default_rng(9)
    value = lambda n: "".join(rng.choice(list("0123456789abcdef"), n - 1)) + "7"
    shared = [value(40) for _ in range(8)]
    rows = [(k, f"some words token = \"{shared[k]}\" more") for k in range(8)] + [(20 + k, f"and vault: {shared[k]} too") for k in range(8)]
    rows += [(40, f"then vault: {value(40)} new"), (41, f"plain order {value(40)} stays"), (42, "nothing 12345678 here")]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    found = {r.doc_id: r.found for r in pii.detect(df).collect()}
    assert found[40] and found[40][0].kind == "secret" and found[41] is None and found[42] is None
    hidden = {r.doc_id: r.text for r in pii.redact(df).collect()}
    assert hidden[40] == "then vault: <SECRET> new" and hidden[42] == rows[-1][1]


def test_url_rules(spark):
    urls = [
        "http://a.example.net/en/1?x", "HTTP://EXAMPLE.NET/en/", "http://example.net/fr/1", "http://net", "http://b.example.com/de/x#y", "http://example.com/en/de/", "https://x.org/fr/", "//net/", None, "",
        "http://notnet/", "http://a.b.c.net/", "http://example.net/en", "ftp://u@net/", "http://net:80/", "x://y://net/", "http://a.example.net/en/1?x",
    ]
    df = spark.createDataFrame([(k, u, 1) for k, u in enumerate(urls)], "page_id long, url string, host int")

    def brute(u):
        if u is None or "://" not in u:
            return "", "", None, "allow"
        rest = u.split("://", 1)[1]
        host = re.match(r"[^/?#]*", rest)[0]
        path, best = re.match(r"[^?#]*", rest[len(host) :])[0], None
        host = re.sub("[A-Z]", lambda m: m[0].lower(), host)
        for verdict, h, p in url_filter.RULES:
            if (host == h or host.endswith("." + h)) and path.startswith(p) and (best is None or len(h + p) > len(best[0])):
                best = h + p, verdict
        return host, path, *(best or (None, "allow"))

    got = sorted(tuple(r) for r in url_filter.judge(df, url_filter.rule_frame(spark)).select("page_id", "host", "path", "rule", "verdict").collect())
    assert got == [(k, *brute(u)) for k, u in enumerate(urls)]
    assert url_filter.judge(df.limit(0), url_filter.rule_frame(spark)).count() == 0
    assert url_filter.judge(df, url_filter.rule_frame(spark, [("block", "q", "/")]).limit(0)).where("verdict = 'block'").count() == 0


def test_sharding_law_and_maps(spark, odd, none, docs, tmp_path):
    eight = sharding.SlotMap.of(8)
    nine = eight.grow()
    assert all(a == b or b == 8 for a, b in zip(eight.owner, nine.owner, strict=True)) and eight == sharding.SlotMap.of(8)
    assert max(Counter(nine.owner).values()) - min(Counter(nine.owner).values()) <= 2
    for df in (docs, odd):
        rows = rows_of(df)
        got = sharding.assign(sharding.sized(df), eight, nine).collect()
        assert len(got) == len(rows)
        assert Counter((r.doc_id, r.size, r.text_crc32) for r in got) == Counter((d, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for d, t in rows)
        for s in range(8):
            own = sorted(r.slot for r in got if r.shard == s)
            assert own == list(range(len(own)))
        assert all(r.grown_shard in (r.shard, 8) for r in got)
    assert sharding.assign(sharding.sized(none), eight).count() == 0
    size = {s: (s * 7919) % 1000 + (40_000 if s % 512 == 0 else 0) for s in range(sharding.SLOTS)}
    even = eight.rebalance(size)
    load = lambda m: [sum(size[s] for s in m.slots_of(k)) for k in range(8)]
    assert max(load(even)) - min(load(even)) <= 0.03 * sum(size.values()) / 8 and len(even.moved) < 500
    sharding.save(spark, eight, str(tmp_path / "maps"))
    sharding.save(spark, even, str(tmp_path / "maps"))
    assert sharding.load(spark, str(tmp_path / "maps"), even.version).owner == even.owner
    with pytest.raises(Exception):  # noqa: B017  a version is never rewritten
        sharding.save(spark, even, str(tmp_path / "maps"))


def test_one_row_of_each_group_by_what_rows_hold(spark):
    t = " ".join(f"w{i}" for i in range(30))
    rows = [(1, t, "a"), (1, "another text that has nothing in common with it", "b"), (2, t + " more", "c"), (2, "and one of its own that only this row holds", "d"), (3, "", "e"), (3, "", "f"), (4, None, "g"), (None, t, "h")]
    df = spark.createDataFrame(rows, "doc_id long, text string, _node string")
    got = jaccard_join.keep_one(df)
    assert got.columns == df.columns
    kept = Counter((r.doc_id, r.text) for r in got.collect())
    assert kept == Counter({rows[0][:2]: 1, rows[1][:2]: 1, rows[3][:2]: 1, (3, ""): 1, (4, None): 1, (None, t): 1})


def test_likeness_by_descent_equals_the_bag_of_leaves():
    rng = np.random.default_rng(4)
    line = lambda: " ".join("".join(rng.choice(list("abc"), 3)) for _ in range(int(rng.integers(1, 30)))) + "."
    for _ in range(40):
        a = [line() for _ in range(int(rng.integers(0, 12)))]
        b = [x for x in a if rng.random() < 0.7] + [line() for _ in range(int(rng.integers(0, 4)))]
        x, y = ("\n".join(t).encode() for t in (a, b))
        bags = [Counter(leaf for s in fingerprint.tree(t) for _, leaves in s for leaf in leaves) for t in (x, y)]
        total = sum(n * k for bag in bags for (_, n), k in bag.items())
        common_bytes = sum(n * min(k, bags[1][h, n]) for (h, n), k in bags[0].items())
        near = fingerprint.likeness(*map(fingerprint.fingerprint, (x, y)))
        assert 0 <= near <= 1 and near <= (2 * common_bytes / total if total else 1) + 1e-9
        assert near >= (2 * common_bytes / total if total else 1) - 0.1


def test_toxicity_works_words_together_as_one_by_one(monkeypatch):
    ws = [b"", b"a", b"ab", b"idiot", "\u00e9\u4e2dx\U0001f600".encode(), b"\xff\xfeabc", b"x" * 5_000]
    for some in (ws, *([w] for w in ws), []):
        word, bucket = toxicity.buckets_of(some)
        assert [bucket[word == k].tolist() for k in range(len(some))] == [toxicity.buckets(w) for w in some]
    model = toxicity.Model(np.random.default_rng(4).normal(size=toxicity.BUCKETS), 0.1)
    raws = [b"", b" . ", *(b" ".join(ws[1:] * k) for k in range(5)), b"q " * 40, *(f"w{k} w{k % 7}".encode() for k in range(50))]
    want = [model.odds(r) for r in raws]
    for remembered, together in ((10, 5), (10, 1_000), (1_000, 7)):
        monkeypatch.setattr(toxicity, "REMEMBERED", remembered)
        monkeypatch.setattr(toxicity, "TOGETHER", together)
        assert toxicity.Model(model.weight, 0.1).all_odds(raws).tolist() == pytest.approx(want)


def test_toxicity_equals_plain_windows_and_separates_given_rows(spark):
    rng = np.random.default_rng(1)
    model = toxicity.Model(rng.normal(size=toxicity.BUCKETS), -0.3)
    for n in (0, 1, 15, 16, 17, 30, 100):
        ws = ["".join(rng.choice(list("abcd"), 4)) for _ in range(n)]
        value = lambda w: model.weight[toxicity.buckets(w.encode())].mean()
        each = [sum(value(w) for w in set(ws[i : i + 16])) / 16 for i in toxicity.places(n)]
        assert model.odds(" ".join(ws).encode()) == pytest.approx(-0.3 + max(each, default=0.0))
        assert not n or {i for a in toxicity.places(n) for i in range(a, min(n, a + 16))} == set(range(n))
    folder = "/root/testdata/sf0.01"
    lab = {r.doc_id: r.toxic for r in spark.read.parquet(f"{folder}/labels.parquet").where("toxic is not null").collect()}
    got = [(r.score, lab[r.doc_id]) for r in toxicity.op2_toxicity(spark, folder).collect() if r.held_out and r.doc_id in lab]
    bad, good = [s for s, y in got if y], [s for s, y in got if not y]
    assert np.mean([x > y for x in bad for y in good]) > 0.75 and np.mean([s < 0.5 for s in good]) > 0.95


def test_co_training_equals_arrays_over_all_rows(spark, monkeypatch):
    rng = np.random.default_rng(6)
    word = lambda bad: "".join(rng.choice(list("#@0XQ" if bad else "abcde"), int(rng.integers(2, 7))))
    rows, lab = [], []
    for i in range(400):
        bad = i % 3 == 0
        rows.append((i, " ".join(word(bad if rng.random() < 0.8 else not bad) for _ in range(20)), "en", "spam" if bad and rng.random() < 0.8 else "web", int(rng.integers(10, 400))))
        if i < 90:
            lab.append((i, int(not bad)))
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").repartition(5)
    labels = spark.createDataFrame(lab, "doc_id long, quality int")
    model = quality.learn(df, labels)
    made = {r.doc_id: bytes(r.f) for r in quality.features(df).collect()}
    drawn = [r.doc_id for r in labels.where(toxicity.remainder(quality.F.col("doc_id"), quality.HELD) != 0).orderBy(quality.F.xxhash64("doc_id"), "doc_id").collect()]
    order = {r.doc_id: k for k, r in enumerate(df.orderBy(quality.F.xxhash64("doc_id"), "doc_id").collect())}
    free = [i for i in made if i >= 90]
    given = [set(), set()]

    def surest(ws):
        out, least = [], np.log(quality.SURE / (1 - quality.SURE))
        views = quality.rows_of([made[i] for i in free])
        for v in (0, 1):
            z, new = np.round(quality.logit(views[v], ws[v]), 9), {}
            for k, sign in ((1, 1), (0, -1)):
                best = sorted((-sign * x, i) for x, i in zip(z, free) if sign * x >= least and i not in given[1 - v])[: quality.SHARED]
                new |= {i: k for _, i in best}
            given[1 - v].update(new)
            ids = sorted(new, key=order.get)
            out.append((quality.rows_of([made[i] for i in ids]), np.array([new[i] for i in ids], float)))
        return out

    twin = quality.co_train(quality.rows_of([made[i] for i in drawn]), np.array([dict(lab)[i] for i in drawn], float), surest)
    assert all(len(g) > 50 for g in given)
    for a, b in zip(model.w, twin.w, strict=True):
        assert np.allclose(a, b, atol=1e-6)
    again = [quality.meta("en", "web", n) for n in (None, 0, 10)]
    assert not again[0][:16].any() and again[2][:16].any()


def test_long_names_before_identifiers_are_found(spark):
    rows = [(i, f"the token = ABCDEFGHIJKLMNOPQRSTUVWXYZabcdef{i:08d}") for i in range(12)] + [(100, "the token = " + "k" * 60 + "01234567abcdef")]
    got = {r.doc_id: r.found for r in pii.detect(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert all(len(got[d]) == 1 and got[d][0].kind == "secret" and (got[d][0].start, got[d][0].end) == (12, len(t)) for d, t in rows)


def test_spread_join_is_the_inner_join(spark):
    many = spark.createDataFrame([(i % 3, i) for i in range(50)], "k long, x long")
    few = spark.createDataFrame([(0, "a"), (1, "b"), (1, "c"), (7, "d")], "k long, y string")
    assert Counter(map(tuple, common.spread_join(many, few, "k").collect())) == Counter(map(tuple, many.join(few, "k").collect()))
    assert common.unused(many, "x", "X", "z") == ["x_", "X_", "z"]


def test_maps_of_the_sharding_query(spark, smallest):
    got = sharding.op10_sharding(spark, smallest).collect()
    total = Counter()
    for r in got:
        total[r.vslot] += r.size
    assert all(r.slot_bytes == total[r.vslot] for r in got)
    load = lambda k: Counter({s: sum(r.size for r in got if getattr(r, k) == s) for s in range(8)})
    gap = lambda c: max(c.values()) - min(c.values())
    assert gap(load("balanced_shard")) < gap(load("shard"))
    assert len({r.map_version for r in got}) == 1 and all(r.grown_shard in (r.shard, 8) for r in got)


def test_pairs_compared_already_form_no_family(spark, monkeypatch):
    """Two unlike documents that meet in a signature were compared once; maps of theirs are not dealt out again."""
    rows = [(2 * k + side, " ".join([*(f"s{k}w{i}" for i in range(5)), *(f"p{k}x{side}y{i}" for i in range(7))])) for k in range(80) for side in (0, 1)]
    held, put = {}, common.Scratch.put
    monkeypatch.setattr(common.Scratch, "put", lambda self, df, name: held.setdefault(name, put(self, df, name)))
    got = jaccard_join.join_documents(spark.createDataFrame(rows, "doc_id long, text string"))
    assert Counter(map(tuple, got.collect())) == brute_components(rows)
    assert held["met"].count() > 0 and held["mixed"].count() == 0


def test_language_model_rounds_take_all_documents_at_any_size(spark):
    """Every round learns from every training document, whatever the number of tokens."""
    train = spark.createDataFrame([(k, "a b c d") for k in range(40)], "doc_id long, text string")
    voc = spark.sparkContext.broadcast(gru_lm.Vocabulary.of([(k + 1, 9) for k in range(30)], 270, 30))
    assert [gru_lm.learned(train, voc, n)[1] for n in (200, 10**7, 10**10)] == [200 * gru_lm.ROUNDS] * 3


def test_few_labels_and_a_view_that_tells_nothing_do_not_keep_bad_documents():
    good, bad = 60, 8
    for seed in range(4):
        rng = np.random.default_rng(seed)
        y = rng.permutation(np.r_[np.ones(good), np.zeros(bad)])
        content, metadata = np.zeros((good + bad, quality.CONTENT)), np.zeros((good + bad, quality.META))
        content[:, 0] = (2 * y - 1) * rng.uniform(0.5, 1.5, len(y))
        metadata[np.arange(len(y)), rng.integers(0, 4, len(y))] = 0.3
        nothing = [((content[:0], metadata[:0]), y[:0])] * 2
        keep = quality.co_train((content, metadata), y, lambda _, nothing=nothing: nothing).log_odds((content, metadata))[2] >= 0
        assert keep[y == 1].all() and keep[y == 0].sum() <= 1
