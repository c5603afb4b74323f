"""Cost measures from Spark's own metrics."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.columns import bounded
from ..operators import bp
from ..session import checkpointed


def rows_scanned(df: DataFrame) -> int:
    """Runs a query that returns few rows, and counts the rows that its scans gave; exchanges that are used again count once."""
    df.collect()
    total, seen, todo = 0, set(), [df._jdf.queryExecution().executedPlan()]
    while todo:
        plan = todo.pop()
        name = plan.nodeName()
        if name == "AdaptiveSparkPlan":
            todo.append(plan.executedPlan())
        elif name.endswith("QueryStage"):
            todo.append(plan.plan())
        elif name == "ReusedExchange":
            continue
        elif plan.children().isEmpty():
            if plan.id() not in seen and plan.metrics().contains("numOutputRows"):
                total += plan.metrics().apply("numOutputRows").value()
            seen.add(plan.id())
        else:
            kids = plan.children()
            todo.extend(kids.apply(i) for i in range(kids.size()))
    return int(total)


def read_volume(cand: DataFrame, pairs: DataFrame, beta: float = 2.0) -> dict[str, int]:
    """Rows of squares that are read for the strengths: fused, and with messages written first."""
    _, squares = bp.start(cand, pairs)
    squares = checkpointed(squares)
    total = lambda f: f.select(F.explode(F.array("a", "b")).alias("m")).agg(F.sum("m"))
    f = squares.select(bounded(beta, F.col("s_fe")).alias("a"), bounded(beta, F.col("s_ef")).alias("b"))
    fused = rows_scanned(total(f))
    written = checkpointed(f)
    return {"fused": fused, "unfused": squares.count() + rows_scanned(total(written))}
