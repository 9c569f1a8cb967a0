"""Alias tables as DataFrames: a weighted draw is one equi-join on (key, bucket)."""

from __future__ import annotations

from collections.abc import Iterator
from decimal import Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window

from ..functions.rng import BIG, below, random60
from ..functions.scratch import materialize
from .primitives import bin_width, locate, prefix_sum, side

#: Items of a group that one task pairs up; a larger group becomes chunks with an alias table over their totals.
CHUNK = 200_000


def pair_up(masses: list[int], capacity: int) -> tuple[list[int], list[int]]:
    """Buckets of equal capacity for items of the given masses: (cut, partner) for each item's own bucket.

    An item lighter than the capacity keeps its mass and borrows the rest from a heavier one; whole numbers
    only, so that cuts and loans of an item add up to its mass exactly.
    """
    cut, other, left = [capacity] * len(masses), list(range(len(masses))), list(masses)
    light = [i for i, m in enumerate(masses) if m < capacity]
    heavy = [i for i, m in enumerate(masses) if m > capacity]
    while light and heavy:
        i, j = light.pop(), heavy[-1]
        cut[i], other[i] = left[i], j
        left[j] -= capacity - left[i]
        if left[j] <= capacity:
            heavy.pop()
            if left[j] < capacity:
                light.append(j)
    return cut, other


def build_alias(df: DataFrame, key: list[str], item: list[str], w: str = "w", chunk: int = CHUNK, split: bool = True, even: bool = False) -> tuple[DataFrame, DataFrame]:
    """(alias, groups) of weighted items in groups of equal ``key``.

    groups: key, total, degree, chunks. alias: key, _no (of a chunk), _bucket, _cut, _own (the bucket's
    item), _mate (its partner), _n (buckets of the chunk), _sum (its weight), and for groups of several chunks
    rows of chunk -1 whose items are chunks. ``item`` columns travel in structs. Groups of equal weights need no pairing: their buckets
    are row numbers. Other groups are paired in Arrow batches, one group after the other; null keys stay out.

    ``split=False``: no group can exceed a chunk, so that chunks need no plan. ``even=True``: all weights are equal.
    """
    for k in key:
        df = df.filter(F.col(k).isNotNull())
    df = df.select(*key, F.struct(*item).alias("_own"), F.col(w).cast(BIG).alias("w")).filter("w > 0")
    groups = df.groupBy(*key).agg(F.sum("w").cast(BIG).alias("total"), F.count(F.lit(1)).alias("degree"), F.ceil(F.count(F.lit(1)) / chunk).cast("long").alias("chunks"))
    nothing = [F.lit(None).cast("long").alias("_own_no"), F.lit(None).cast("long").alias("_mate_no")]
    names = [*key, "_no", "_bucket", "_cut", "_own", "_mate", "_n", "_sum"]
    if not split:
        return _buckets(df.withColumn("_no", F.lit(0).cast("long")), [*key, "_no"], even).select(*names, *nothing), groups
    # only groups of several chunks are looked up, at most one for each chunk of rows
    rows = df.join(groups.filter("chunks > 1").select(*key, "chunks"), key, "left").withColumn("chunks", F.coalesce("chunks", F.lit(1).cast("long"))) if key else df.crossJoin(F.broadcast(groups.select("chunks")))
    rows = rows.withColumn("_hash_no", F.when(F.col("chunks") > 1, F.pmod(F.xxhash64("_own"), F.col("chunks"))).cast("long"))
    # a chunk without items has no number: a draw over chunk numbers always finds one
    dense = rows.filter("chunks > 1").select(*key, "_hash_no").distinct()
    by = Window.partitionBy(*(key or [F.lit(0)]))
    dense = dense.withColumns({"_no": F.row_number().over(by.orderBy("_hash_no")).cast("long") - 1, "_chunks": F.count(F.lit(1)).over(by)})
    rows = rows.join(dense.drop("_chunks"), [*key, "_hash_no"], "left").withColumn("_no", F.coalesce("_no", F.lit(0).cast("long")))
    filled = dense.groupBy(*key).agg(F.max("_chunks").alias("_filled"))
    if key:
        groups = groups.join(filled, key, "left").withColumn("chunks", F.coalesce("_filled", "chunks")).drop("_filled")
    else:
        groups = groups.crossJoin(F.broadcast(filled)).withColumn("chunks", F.coalesce("_filled", "chunks")).drop("_filled")
    low = _buckets(rows, [*key, "_no"], even)
    tops = rows.filter("chunks > 1").groupBy(*key, "_no").agg(F.sum("w").cast(BIG).alias("w"))
    tops = _buckets(tops.withColumns({"_own": F.struct("_no")}).withColumn("_no", F.lit(-1).cast("long")), [*key, "_no"])
    return low.select(*names, *nothing).unionByName(
        tops.select(*key, "_no", "_bucket", "_cut", F.lit(None).cast(low.schema["_own"].dataType).alias("_own"), F.lit(None).cast(low.schema["_own"].dataType).alias("_mate"), "_n", "_sum", F.col("_own._no").alias("_own_no"), F.col("_mate._no").alias("_mate_no"))
    ), groups


def _buckets(rows: DataFrame, key: list[str], all_even: bool = False) -> DataFrame:
    own = Window.partitionBy(*key)
    rows = rows.select(*key, "_own", "w")
    if all_even:
        rows = rows.withColumns({"_n": F.count(F.lit(1)).over(own), "_sum": F.sum("w").over(own).cast(BIG), "_bucket": F.row_number().over(own.orderBy("_own")).cast("long") - 1})
        return rows.select(*key, "_bucket", F.col("_sum").alias("_cut"), "_own", F.col("_own").alias("_mate"), "_n", "_sum")
    rows = rows.withColumns({"_n": F.count(F.lit(1)).over(own), "_sum": F.sum("w").over(own).cast(BIG), "_even": F.min("w").over(own) == F.max("w").over(own), "_bucket": F.row_number().over(own.orderBy("_own")).cast("long") - 1})
    even = rows.filter("_even").select(*key, "_bucket", F.col("_sum").alias("_cut"), "_own", F.col("_own").alias("_mate"), "_n", "_sum")
    uneven = rows.filter("not _even").select(*key, "_bucket", "_own", "w", "_n", "_sum").repartition(*key).sortWithinPartitions(*key, "_bucket")
    schema = T.StructType([*(uneven.schema[k] for k in [*key, "_bucket"]), T.StructField("_cut", T.DecimalType(38, 0)), uneven.schema["_own"], T.StructField("_mate", uneven.schema["_own"].dataType), uneven.schema["_n"], uneven.schema["_sum"]])
    return even.unionByName(uneven.mapInArrow(_pairing(len(key)), schema))


def _pairing(n_key: int):
    """Groups come in runs of ``_n`` rows; a run may go on in the next batch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rest: pa.Table | None = None
        for batch in batches:
            t = pa.Table.from_batches([batch])
            t = t if rest is None else pa.concat_tables([rest, t])
            degree = t.column("_n").to_numpy()
            at = 0
            while at < len(t) and at + int(degree[at]) <= len(t):
                at += int(degree[at])
            if at:
                yield from _paired(t.slice(0, at), n_key)
            rest = t.slice(at)

    return run


def _paired(t: pa.Table, n_key: int) -> Iterator[pa.RecordBatch]:
    degree, w = t.column("_n").to_numpy(), [int(x) for x in t.column("w").to_pylist()]
    cuts: list[Decimal] = []
    partner = np.empty(len(t), np.int64)
    at = 0
    while at < len(t):
        d = int(degree[at])
        own = w[at : at + d]
        cut, other = pair_up([d * x for x in own], sum(own))
        cuts += [Decimal(c) for c in cut]
        partner[at : at + d] = np.array(other) + at
        at += d
    a = t.column("_own").combine_chunks()
    a = pa.concat_arrays(a.chunks) if isinstance(a, pa.ChunkedArray) else a
    columns = [*(t.column(k) for k in range(n_key + 1)), pa.array(cuts, pa.decimal128(38, 0)), a, a.take(pa.array(partner)), t.column("_n"), t.column("_sum")]
    names = [*t.schema.names[: n_key + 1], "_cut", "_own", "_mate", "_n", "_sum"]
    yield from pa.table(columns, names=names).combine_chunks().to_batches()


def draw_alias(probes: DataFrame, alias: DataFrame, groups: DataFrame | None, key: dict[str, str], seed: int, where: list[Column | str | int], out: str, several: bool = False, backend: str = "xxhash64", large: bool = False) -> DataFrame:
    """Probes with ``out``: one weighted draw (a struct) from the group of their key.

    ``key`` maps alias columns to probe columns. Probes carry ``_deg`` (or get it from ``groups``); rows without
    a group are dropped. ``several``: some group has more than one chunk, so that a chunk is drawn first. ``large``:
    the tables are not broadcast.
    """
    on = [F.col(f"p.{p}") == F.col(f"x.{k}") for k, p in key.items()]
    if groups is not None:
        g = groups.select(*(F.col(k).alias(f"_g{i}") for i, k in enumerate(key)), F.col("degree").alias("_deg"), F.col("chunks").alias("_chunks"))
        probes = probes.join(side(g, large), [F.col(p) == F.col(f"_g{i}") for i, p in enumerate(key.values())]).drop(*(f"_g{i}" for i in range(len(key)))) if key else probes.crossJoin(F.broadcast(g))
    names = [c for c in probes.columns if c not in ("_deg", "_chunks", "_chunk", "_d")]
    bits = lambda role: random60(seed, *where, role, backend=backend)
    if several:
        tops = alias.filter("_no = -1")
        sizes = alias.filter("_no >= 0 and _bucket = 0").select(*key, "_no", F.col("_n").alias("_d"))
        p = probes.withColumn("_b", F.when(F.col("_chunks") > 1, bits("chunk") % F.col("_chunks")).otherwise(-1)).alias("p")
        met = p.join(tops.select(*key, "_bucket", "_cut", "_sum", "_own_no", "_mate_no").alias("x"), [*on, F.col("p._b") == F.col("x._bucket")], "left")
        chunk = F.when(F.col("x._bucket").isNull(), F.lit(0)).when(below(bits("chunk-cut"), F.col("x._sum")) < F.col("x._cut"), F.col("x._own_no")).otherwise(F.col("x._mate_no"))
        p = met.select("p.*", chunk.cast("long").alias("_chunk")).alias("p")
        probes = p.join(side(sizes, large).alias("x"), [*on, F.col("p._chunk") == F.col("x._no")]).select("p.*", "x._d")
    else:
        probes = probes.withColumns({"_chunk": F.lit(0).cast("long"), "_d": F.col("_deg")})
    p = probes.withColumn("_b", bits("bucket") % F.col("_d")).alias("p")
    x = alias.filter("_no >= 0").select(*key, "_no", "_bucket", "_cut", "_sum", "_own", "_mate")
    met = p.join(side(x, large).alias("x"), [*on, F.col("p._chunk") == F.col("x._no"), F.col("p._b") == F.col("x._bucket")])
    pick = F.when((F.col("x._cut") >= F.col("x._sum")) | (below(bits("cut"), F.col("x._sum")) < F.col("x._cut")), F.col("x._own")).otherwise(F.col("x._mate"))
    return met.select(*(F.col(f"p.{c}") for c in names), pick.alias(out))


def draw_cumulative(df: DataFrame, key: list[str], item: list[str], w: str, probes: DataFrame, seed: int, where: list[Column | str | int], out: str) -> DataFrame:
    """Probes (with the columns ``key``) and ``out``: a weighted draw by cumulative weights, to compare with alias tables.

    A draw is a range lookup instead of an equality on buckets; sums run over all groups at once, so that a group
    of any size is spread over tasks. ``item`` must tell the rows of a group apart.
    """
    for k in key:
        df = df.filter(F.col(k).isNotNull())
    rows = df.select(*key, F.struct(*item).alias("_item"), F.col(w).cast(BIG).alias("w")).filter("w > 0")
    rows = materialize(prefix_sum(rows, [*key, "_item"], "w", "cum"), "cumulative")
    groups = rows.groupBy(*(F.col(k).alias(f"_g{i}") for i, k in enumerate(key))).agg(F.min("cum").cast(BIG).alias("_start"), F.sum("w").cast(BIG).alias("_total"))
    p = probes.join(groups, [F.col(k) == F.col(f"_g{i}") for i, k in enumerate(key)]) if key else probes.crossJoin(F.broadcast(groups.filter("_total > 0")))
    at = F.col("_start") + below(random60(seed, *where, "bucket"), F.col("_total"))
    met = locate(p, at, rows.select(F.col("_item").alias(out), F.col("cum").alias("_cum"), F.col("w").alias("_w")), bin_width(rows))
    return met.select(*probes.columns, out)


def weighted_sample(df: DataFrame, item: list[str], w: str, k: int, by: list[str] | None = None, seed: int = 0, chunk: int = CHUNK) -> DataFrame:
    """``k`` independent weighted draws from each group: by..., draw, item..."""
    by = by or []
    alias, groups = build_alias(df, by, item, w, chunk)
    probes = groups.select(*(F.col(b).alias(f"_by_{b}") for b in by), F.col("degree").alias("_deg"), F.col("chunks").alias("_chunks"), F.explode(F.sequence(F.lit(0).cast("long"), F.lit(k - 1).cast("long"))).alias("draw"))
    out = draw_alias(probes, alias, None, {b: f"_by_{b}" for b in by}, seed, [*(F.col(f"_by_{b}") for b in by), F.col("draw")], "_item", several=True)
    return out.select(*(F.col(f"_by_{b}").alias(b) for b in by), "draw", *(F.col("_item")[i].alias(i) for i in item))


def alias_mass(alias: DataFrame, key: list[str]) -> DataFrame:
    """key, _no, item, mass: what the buckets hold of every item; it must be weight times buckets."""
    rows = alias.filter("_no >= 0")
    own = rows.select(*key, "_no", F.col("_own").alias("item"), F.col("_cut").alias("m"))
    lent = rows.select(*key, "_no", F.col("_mate").alias("item"), (F.col("_sum") - F.col("_cut")).cast(BIG).alias("m"))
    return own.unionByName(lent).groupBy(*key, "_no", "item").agg(F.sum("m").cast(BIG).alias("mass"))
