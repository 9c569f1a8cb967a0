"""Draws as rows, distributed ranks and prefix sums: nothing is ever sorted in one task."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.rng import BIG
from ..functions.scratch import materialize

BEFORE = (Window.unboundedPreceding, -1)
#: Rows up to which a side of a join may be broadcast.
BROADCAST_ROWS = 100_000


def side(df: DataFrame, large: bool) -> DataFrame:
    """A side of a join that is not broadcast if it is ``large``.

    Spark takes the bytes of the files for the size of a table; keys in order and columns of one value are stored in
    a fiftieth of what they take in the driver's memory, where a broadcast is built.
    """
    return df.hint("merge") if large else df


def explode_draws(requests: DataFrame, column: str = "draw") -> DataFrame:
    """One row for each draw. Draws come in blocks of a million, so that a huge request spreads over tasks."""
    blocks = requests.filter("k > 0").withColumn("_block", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col("k") - 1) / 1_000_000).cast("long"))))
    last = F.least(F.col("k"), (F.col("_block") + 1) * 1_000_000) - 1
    return blocks.withColumn(column, F.explode(F.sequence(F.col("_block") * 1_000_000, last))).drop("_block")


def rank_by_number(df: DataFrame, value: str, ties: list[str], width: Column | int, out: str, by: tuple[str, ...] = ()) -> DataFrame:
    """0-based rank by a non-negative whole number and ``ties``: rows fall into ranges of ``width`` of the number.

    Only the counts of the ranges are summed in order; within a range rows are numbered on their own. ``by``: ranks
    start again for each value of these columns (not null), one of which may hold any share of the rows.
    """
    d = df.withColumn("_bin", F.floor(F.col(value) / width).cast("long"))
    upto = Window.partitionBy(*by).orderBy("_bin").rowsBetween(*BEFORE)
    base = d.groupBy(*by, "_bin").agg(F.count(F.lit(1)).alias("_n")).withColumn("_base", F.coalesce(F.sum("_n").over(upto), F.lit(0))).drop("_n")
    rn = F.row_number().over(Window.partitionBy(*by, "_bin").orderBy(value, *ties)).cast("long") - 1
    return d.withColumn("_rn", rn).join(base, [*by, "_bin"]).withColumn(out, F.col("_base") + F.col("_rn")).drop("_bin", "_rn", "_base")


def _ranged(df: DataFrame, order: list[str]) -> DataFrame:
    """Rows with the number of their range partition, written so that every later read sees the same ranges."""
    return materialize(df.repartitionByRange(*order).withColumn("_part", F.spark_partition_id()), "ranged")


def distributed_rank(df: DataFrame, order: list[str], out: str = "rank") -> DataFrame:
    """1-based rank in the given order, as ``row_number()`` over everything would give it (ties: any order)."""
    d = _ranged(df, order)
    base = d.groupBy("_part").agg(F.count(F.lit(1)).alias("_n")).withColumn("_base", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(*BEFORE)), F.lit(0))).drop("_n")
    rn = F.row_number().over(Window.partitionBy("_part").orderBy(*order)).cast("long")
    return d.withColumn("_rn", rn).join(F.broadcast(base), "_part").withColumn(out, F.col("_base") + F.col("_rn")).drop("_part", "_rn", "_base")


def prefix_sum(df: DataFrame, order: list[str], w: str, out: str) -> DataFrame:
    """The sum of ``w`` over all rows before a row in the given (total) order."""
    d = _ranged(df, order)
    base = d.groupBy("_part").agg(F.sum(w).alias("_n")).withColumn("_base", F.coalesce(F.sum("_n").over(Window.orderBy("_part").rowsBetween(*BEFORE)), F.lit(0))).drop("_n")
    own = F.coalesce(F.sum(w).over(Window.partitionBy("_part").orderBy(*order).rowsBetween(*BEFORE)), F.lit(0))
    return d.withColumn("_own", own).join(F.broadcast(base), "_part").withColumn(out, (F.col("_base") + F.col("_own")).cast("decimal(38,0)")).drop("_part", "_own", "_base")


def quotient(x: Column, y: Column) -> Column:
    """Whole quotient of decimals. Decimal division rounds, so the remainder is taken off first."""
    return ((x - x % y) / y).cast(BIG)


def bin_width(rows: DataFrame) -> int:
    """Mean weight of ``rows`` (w): bins of that width number as many as the rows, so that rows at most double
    when they are written to all their bins, and a bin holds at most two rows more than the mean weight."""
    n, total = rows.agg(F.count(F.lit(1)), F.coalesce(F.sum("w"), F.lit(0))).first()
    return max(1, -(-int(total) // max(1, n)))


def locate(probes: DataFrame, at: Column, rows: DataFrame, width: int) -> DataFrame:
    """Probes with the row whose [_cum, _cum + _w) holds ``at``; an equi-join on bins, however many rows a key has."""
    w = F.lit(width).cast(BIG)
    first, last = quotient(F.col("_cum"), w).cast("long"), quotient(F.col("_cum") + F.col("_w") - 1, w).cast("long")
    binned = rows.filter("_w > 0").withColumn("_bin", F.explode(F.sequence(first, last)))
    p = probes.withColumn("_at", at.cast(BIG)).withColumn("_pb", quotient(F.col("_at"), w).cast("long"))
    return p.join(binned, F.col("_pb") == F.col("_bin")).filter((F.col("_cum") <= F.col("_at")) & (F.col("_at") < F.col("_cum") + F.col("_w"))).drop("_pb", "_bin")
