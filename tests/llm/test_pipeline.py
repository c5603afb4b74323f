"""The pipeline's stages against brute force on small tables."""

import corpus_pipeline
from test_operators import brute_components, brute_hits, plain_spans, rows_of

from graphalign.llm import sentencepiece_bpe


def test_each_stage_on_what_the_one_before_kept(spark, smallest, tmp_path):
    docs = spark.read.parquet(f"{smallest}/documents.parquet")
    columns, steps = docs.columns, [docs]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, steps[-1], smallest)
        out.write.parquet(str(tmp_path / name))
        steps.append(spark.read.parquet(str(tmp_path / name)))
    raw, good, single, clean, hidden, ids = steps
    assert all(s.columns == columns for s in steps[:5])
    bad = {r.doc_id for r in spark.read.parquet(f"{smallest}/labels.parquet").where("quality = 0").collect()}
    kept = {r.doc_id for r in good.collect()}
    assert len(kept & bad) <= 0.2 * len(bad) and len(kept) >= 0.7 * raw.count()
    want = brute_components(rows_of(good))
    assert {r.doc_id for r in single.collect()} == {c for _, _, c in want}
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{smallest}/benchmark.parquet").collect()]
    assert {d for d, _ in rows_of(clean)} == {d for d, t in rows_of(single) if not brute_hits(t, items)[1]}
    texts = dict(rows_of(clean))
    for d, t in rows_of(hidden):
        assert not plain_spans(t) and (t == texts[d]) == (not plain_spans(texts[d]) and "<SECRET>" not in t)
    own = sentencepiece_bpe.Agenda.from_model(sentencepiece_bpe.default_model())
    whole = dict(rows_of(hidden))
    assert {r.doc_id: list(r.ids) for r in ids.collect()} == {d: own.encode(t) for d, t in whole.items()}


def test_the_whole_run_on_odd_rows(spark, smallest, tmp_path):
    from test_operators import ODD

    extra = [(i, t, "en", None, len(t or ""), f"x{i}", 1.0) for i, t in ODD] + [(50 + i, r, "en", "web", len(r), None, 2.0) for i, r in enumerate(["One plain text of several words, which goes on for a while."] * 3)]
    schema = "doc_id long, text string, lang string, source string, n_chars long, _node string, _found double"
    lab = spark.createDataFrame([(1, 1, 0), (50, 1, 0), (7, 0, 0), (7, None, 0)], "doc_id long, quality int, toxic int")
    for name, rows in (("full", extra), ("empty", [])):
        folder = tmp_path / name
        spark.createDataFrame(rows, schema).write.parquet(str(folder / "documents.parquet"))
        lab.write.parquet(str(folder / "labels.parquet"))
        spark.read.parquet(f"{smallest}/benchmark.parquet").write.parquet(str(folder / "benchmark.parquet"))
        got = corpus_pipeline.run(spark, str(folder)).collect()
        assert (not got) if not rows else sum(r.doc_id in (50, 51, 52) for r in got) == 1
        assert all(r.n_tokens == len(r.ids) for r in got)
