"""Messages between client and cluster, and what batching saves."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def body(df: DataFrame, columns: list[str], form: str = "xml") -> Column:
    row = F.struct(*columns)
    return F.to_xml(row) if form == "xml" else F.to_json(row)


def null_operation(d: DataFrame, form: str = "xml") -> DataFrame:
    """(n, ok): messages of one number (id), written and read again."""
    if form == "xml":
        back = F.from_xml(F.to_xml(F.struct("id")), "id long")
    else:
        back = F.from_json(F.to_json(F.struct("id")), "id long")
    return d.select((back["id"] == F.col("id")).alias("ok")).agg(F.count(F.lit(1)).alias("n"), F.count_if("ok").alias("ok"))


def amortised(requests: DataFrame, batch: str, fixed: float, each: float) -> DataFrame:
    """Cost of n requests in batches: messages times the fixed cost, and the work itself."""
    return requests.select(batch, "requests", (F.ceil(F.col("requests") / F.col(batch)) * fixed + F.col("requests") * each).alias("cost"))


def fit(times: DataFrame) -> DataFrame:
    """(fixed, each, r2) of seconds over counts."""
    return times.agg(F.regr_intercept("seconds", "n").alias("fixed"), F.regr_slope("seconds", "n").alias("each"), F.regr_r2("seconds", "n").alias("r2"))
