"""Approximate aggregates from samples, with confidence intervals."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Fixed value: two-sided 99.9 % of the normal law.
Z999 = 3.2905


def approx_aggregates(samples: DataFrame, sizes: DataFrame, x: Column) -> DataFrame:
    """op_id, n, total, avg, avg_error, sum, sum_error: size times mean, errors at 99.9 %.

    ``samples``: op_id and what ``x`` reads; ``sizes``: op_id, total (exact, or an estimate for a disjunction).
    """
    s = samples.groupBy("op_id").agg(F.count(x).alias("n"), F.avg(x).alias("avg"), F.stddev_samp(x).alias("_sd")).join(sizes, "op_id")
    error = F.lit(Z999) * F.coalesce("_sd", F.lit(0.0)) / F.sqrt("n")
    t = F.col("total").cast("double")
    return s.select("op_id", "n", "total", "avg", error.alias("avg_error"), (t * F.col("avg")).alias("sum"), (t * error).alias("sum_error"))


def selectivity(samples: DataFrame, condition: Column) -> DataFrame:
    """op_id, n, share, error (99.9 %): the part of the selection that meets a further condition."""
    x = condition.cast("int").cast("double")
    return samples.groupBy("op_id").agg(F.count(F.lit(1)).alias("n"), F.avg(x).alias("share"), (F.lit(Z999) * F.stddev_samp(x) / F.sqrt(F.count(F.lit(1)))).alias("error"))


def attach_payload(samples: DataFrame, payload: DataFrame, on: list[str]) -> DataFrame:
    """Late join of columns that are no attributes; the samples are the small side, AQE broadcasts them if they fit."""
    return samples.join(payload, on, "left")


def assert_fd(df: DataFrame, key: list[str]) -> None:
    """Payload must be a function of the attributes it is attached by."""
    if not df.groupBy(*key).count().filter("count > 1").isEmpty():
        raise ValueError(f"{key} is no key")
