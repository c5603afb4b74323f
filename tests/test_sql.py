"""SQL functions and table functions, readers and sinks."""

import pytest
from pyspark.sql import functions as F

from graphalign.functions import sqlapi
from graphalign.sources import tables as S


def test_sql_functions(spark):
    m = spark.createDataFrame([(0, 5), (1, 6)], "u long, v long")
    sqlapi.register(spark, mapping=m, edges=spark.createDataFrame([(0, 1), (2, 2)], "src long, dst long"))
    row = spark.sql("SELECT ga_dot(array(1D, 2D), array(3D, 4D)) AS d, ga_cosine(array(1D, 0D), array(2D, 0D)) AS c, ga_bound(2D, -0.5D) AS b").first()
    assert (row.d, row.c, row.b) == (11.0, 1.0, 1.5)
    assert {tuple(r) for r in spark.sql("SELECT p.u, p.v FROM edges, LATERAL ga_pairs(src, dst) p").collect()} == {(0, 1), (1, 0)}
    assert tuple(spark.sql("SELECT * FROM ga_metrics(TABLE(mapping) WITH SINGLE PARTITION)").first()) == (2, 2, 2, True)
    blocks = spark.createDataFrame([(b, i, j, float(abs(i - j))) for b in (0, 1) for i in range(3) for j in range(3)], "block long, u long, v long, cost double")
    got = blocks.groupBy("block").applyInPandas(sqlapi.sinkhorn_block, "block long, u long, v long, p double").collect()
    assert all(sum(r.p for r in got if r.block == b and r.v == j) == pytest.approx(1) for b in (0, 1) for j in range(3))


def test_readers_and_sinks(spark, tmp_path):
    (tmp_path / "e.tsv").write_text("% comment\n1\t2\n2\t3\n")
    (tmp_path / "e.json").write_text('{"src": 1, "dst": 2}\n{"src": 2, "dst": 3}\n')
    for kind, path in (("csv", "e.tsv"), ("json", "e.json")):
        assert {tuple(r) for r in S.edge_list(spark, str(tmp_path / path), kind, "\t").collect()} == {(1, 2), (2, 3)}
    m = spark.createDataFrame([(i, i, i, 1.0) for i in range(40)], "eid long, u long, v long, w double")
    S.write_mapping(m, str(tmp_path / "m"), 4)
    assert spark.read.parquet(str(tmp_path / "m")).where("part = 1").count() == 10
    S.write_history(spark, [(1, "y", 2.0, 3, 8.0)], str(tmp_path / "h"))
    assert spark.read.parquet(str(tmp_path / "h")).first().objective == 8.0


def test_bucketed_tables_meet_without_a_shuffle(spark):
    try:
        a, b = (S.write_bucketed(spark.range(1_000).select(F.col("id").alias("e"), F.lit(k).alias(f"x{k}")), f"bucketed_{k}", "e", 4) for k in (1, 2))
        both = a.hint("merge").join(b, "e")
        assert both.count() == 1_000 and "Exchange" not in both._jdf.queryExecution().executedPlan().toString()
    finally:
        for k in (1, 2):
            spark.sql(f"DROP TABLE IF EXISTS bucketed_{k}")


def test_every_query_has_a_stable_schema(spark, smallest):
    from graphalign.plans.catalog import QUERIES
    from graphalign.plans.oracles import SQL

    assert set(SQL) <= set(QUERIES)
    for name in ("graph_page_shared_link", "graph_nation_trade", "events_session", "degree_cube", "prior_candidates"):
        df = QUERIES[name](spark, smallest)
        assert len(set(df.columns)) == len(df.columns) and df.count() >= 0


def test_grouping_sets_equal_their_sql(spark, tmp_path):
    """On a graph with edges, and on one without any, of which SQL still gives the whole's row."""
    import duckdb

    from graphalign.plans.catalog import QUERIES
    from graphalign.plans.oracles import SQL

    for name, common in (("edges", 30), ("none", 3)):
        rows = [(o, p) for o in range(common) for p in range(4)] + [(o, 9) for o in range(common - 1)]
        spark.createDataFrame(rows, "l_orderkey long, l_suppkey long").write.parquet(str(tmp_path / name / "lineitem.parquet"))
        db = duckdb.connect()
        db.execute(f"CREATE VIEW lineitem AS SELECT * FROM '{tmp_path / name}/lineitem.parquet/*.parquet'")
        for query in ("degree_cube", "degree_grouping_sets"):
            want = [tuple(r) for r in db.execute(SQL[query]).fetchall()]
            got = [tuple(r) for r in QUERIES[query](spark, str(tmp_path / name)).collect()]
            assert sorted(got, key=str) == sorted(want, key=str) and len(got) > (name == "edges")
