from decimal import Decimal

from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from joinsampler.functions.rng import below, random60
from joinsampler.functions.stats import chi_square_limit, chi_square_uniform
from joinsampler.operators.alias import alias_mass, build_alias, draw_cumulative, pair_up, weighted_sample


@settings(max_examples=200, deadline=None)
@given(st.lists(st.integers(1, 10**20), min_size=1, max_size=40))
def test_buckets_hold_every_mass_exactly(w):
    d, total = len(w), sum(w)
    cut, other = pair_up([d * x for x in w], total)
    mass = [0] * d
    for i, (c, j) in enumerate(zip(cut, other, strict=True)):
        assert 0 <= c <= total
        mass[i] += c
        mass[j] += total - c
    assert mass == [d * x for x in w]


def test_alias_tables_in_spark(spark):
    rows = [(g, i, 1 + (i * 7) % 5 if g else 3) for g in range(3) for i in range(40)] + [(None, 1, 1), (9, 1, 0)]
    df = spark.createDataFrame(rows, "g int, i int, w long")
    for chunk in (7, 1000):
        alias, groups = build_alias(df, ["g"], ["i"], chunk=chunk)
        got = {r["g"]: (r["total"], r["degree"], r["chunks"]) for r in groups.collect()}
        assert set(got) == {0, 1, 2}  # null keys and zero weights stay out
        assert got[0][:2] == (Decimal(120), 40)
        assert got[0][2] <= -(-40 // chunk)
        own = alias.filter("_no >= 0").select("g", "_no", "_n").distinct()
        m = alias_mass(alias, ["g"]).join(own, ["g", "_no"]).collect()
        w = {(g, i): x for g, i, x in rows if g is not None}
        assert sorted((r["g"], r["item"]["i"]) for r in m) == sorted(k for k, x in w.items() if x)
        assert all(r["mass"] == w[r["g"], r["item"]["i"]] * r["_n"] for r in m)


def test_weighted_sample_is_reproducible_and_within_support(spark):
    df = spark.createDataFrame([(i, i) for i in range(5)], "i int, w long")
    a = weighted_sample(df, ["i"], "w", 2000, seed=3, chunk=2)
    counts = {r["i"]: r["count"] for r in a.groupBy("i").count().collect()}
    assert 0 not in counts
    assert sum(counts.values()) == 2000
    assert all(abs(counts[i] - 200 * i) < 5 * (200 * i) ** 0.5 for i in range(1, 5))
    assert a.orderBy("draw").collect() == weighted_sample(df.repartition(3), ["i"], "w", 2000, seed=3, chunk=2).orderBy("draw").collect()


def test_small_chunks_keep_the_law(spark):
    """Items go to chunks by hash, so that some chunk may be empty."""
    for n, chunk in ((12, 2), (5, 1), (3, 2)):
        df = spark.createDataFrame([("a", i, 1) for i in range(n)], "g string, i int, w long")
        for by in ([], ["g"]):
            counts = weighted_sample(df, ["i"], "w", 6000, by, seed=3, chunk=chunk).groupBy("i").count()
            assert counts.agg(F.sum("count")).first()[0] == 6000
            assert chi_square_uniform(counts, n) < chi_square_limit(n - 1)


def test_below_is_exact_at_the_ends(spark):
    top = (1 << 60) - 1
    df = spark.createDataFrame([(0, 7), (top, 7), (top, 10**18), (1 << 59, 10)], "h long, w long")
    assert [int(r[0]) for r in df.select(below(F.col("h"), F.col("w"))).collect()] == [0, 6, top * 10**18 >> 60, 5]


def test_streams_are_independent(spark):
    d = spark.range(20_000).select((random60(1, F.col("id"), "cut") % 10).alias("a"), (random60(1, F.col("id"), "bucket") % 10).alias("b"))
    n = {(r["a"], r["b"]): r["count"] for r in d.groupBy("a", "b").count().collect()}
    x2 = sum((n.get((i, j), 0) - 200) ** 2 / 200 for i in range(10) for j in range(10))
    assert x2 < 170


def test_cumulative_draws_follow_the_weights(spark):
    items = spark.createDataFrame([("a", 1, 1), ("a", 2, 6), ("a", 3, 0), ("b", 4, 2), (None, 5, 9)], "g string, i int, w int")
    probes = spark.range(7000).select(F.lit("a").alias("g"), F.col("id").alias("draw")).unionByName(spark.range(5).select(F.lit("z").alias("g"), F.col("id").alias("draw")))
    got = {r[0]: r[1] for r in draw_cumulative(items, ["g"], ["i"], "w", probes, 3, [F.col("draw")], "item").groupBy("item.i").count().collect()}
    assert sum(got.values()) == 7000
    assert set(got) == {1, 2}
    assert abs(got[1] - 1000) < 150
