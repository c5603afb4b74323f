"""The methods from SQL: views and functions of a session."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql.functions import udtf
from pyspark.sql.types import StructType
from pyspark.sql.udtf import AnalyzeArgument, AnalyzeResult


@udtf(returnType="u bigint, v bigint")
class GraphPairs:
    """Both directions of an edge: SELECT * FROM edges, LATERAL ga_pairs(src, dst)."""

    def eval(self, src: int, dst: int):
        if src is not None and dst is not None and src != dst:
            yield src, dst
            yield dst, src


@udtf
class AlignMetrics:
    """Rows, distinct u and v, and whether a table of pairs is a matching: ga_metrics(TABLE(...) WITH SINGLE PARTITION), for tables of checked size."""

    @staticmethod
    def analyze(rows: AnalyzeArgument) -> AnalyzeResult:
        names = [f.name for f in getattr(rows.dataType, "fields", [])]
        if not {"u", "v"} <= set(names):
            raise ValueError("the table needs columns u and v")
        return AnalyzeResult(schema=StructType().add("n", "long").add("n_u", "long").add("n_v", "long").add("valid", "boolean"))

    def __init__(self):
        self.n, self.u, self.v = 0, set(), set()

    def eval(self, row):
        self.n += 1
        self.u.add(row["u"])
        self.v.add(row["v"])

    def terminate(self):
        yield self.n, len(self.u), len(self.v), self.n == len(self.u) == len(self.v)


def register(spark: SparkSession, **views: DataFrame) -> None:
    """SQL functions ga_dot, ga_cosine and ga_bound (plain SQL, so that they are compiled with the query), the two table functions, and the given views."""
    for sql in (
        "CREATE OR REPLACE TEMPORARY FUNCTION ga_dot(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x)",
        "CREATE OR REPLACE TEMPORARY FUNCTION ga_cosine(a ARRAY<DOUBLE>, b ARRAY<DOUBLE>) RETURNS DOUBLE RETURN aggregate(zip_with(a, b, (x, y) -> x * y), 0D, (s, x) -> s + x) / sqrt(aggregate(a, 0D, (s, x) -> s + x * x) * aggregate(b, 0D, (s, x) -> s + x * x))",
        "CREATE OR REPLACE TEMPORARY FUNCTION ga_bound(beta DOUBLE, s DOUBLE) RETURNS DOUBLE RETURN greatest(0D, least(beta, beta + s))",
    ):
        spark.sql(sql)
    spark.udtf.register("ga_pairs", GraphPairs)
    spark.udtf.register("ga_metrics", AlignMetrics)
    for name, df in views.items():
        df.createOrReplaceTempView(name)


def sinkhorn_block(cost: pd.DataFrame) -> pd.DataFrame:
    """For groupBy(block).applyInPandas: the transport of one block of (block, u, v, cost)."""
    reg, sweeps = 0.05, 50
    from ..operators.embed import transport

    m = cost.pivot(index="u", columns="v", values="cost").fillna(cost["cost"].max() + 10 * reg)
    out = pd.DataFrame(transport(m.to_numpy(), reg, sweeps), m.index, m.columns).stack().rename("p").reset_index()
    out.insert(0, "block", cost["block"].iloc[0])
    return out
