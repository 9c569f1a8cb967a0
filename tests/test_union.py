from fractions import Fraction
from itertools import permutations

import numpy as np
import pytest
from pyspark.sql import functions as F

from joinsampler.condition import Dnf
from joinsampler.functions.stats import chi_square_limit, chi_square_uniform
from joinsampler.operators.hardness import disjoint, disjointness_instance
from joinsampler.operators.union import ExplicitSets, accept, choose_set, coverage_steps, estimate_union_size, second_owner_misses
from joinsampler.plans.hypergraph import SchemaGraph

SETS = [(1, 1), (1, 2), (1, 3), (1, 4), (2, 3), (2, 4), (2, 5), (3, 4)]


def test_threshold_mean_by_enumeration():
    for m in range(1, 7):
        for deg in range(1, m + 1):
            total, n = Fraction(0), 0
            for order in permutations(range(m - 1)):  # owners among the others: 0 .. deg-2
                misses = next((i for i, s in enumerate(order) if s < deg - 1), m - 1)
                total, n = total + misses + 1, n + 1
            assert total / n == Fraction(m, deg)


def test_partial_shuffle_has_the_same_mean():
    rng = np.random.default_rng(1)
    for m, owners in ((5, {0, 3}), (6, {2}), (4, {0, 1, 2, 3}), (1, {0})):
        mine = min(owners)
        f = [second_owner_misses(m, mine, owners.__contains__, rng)[0] + 1 for _ in range(4000)]
        assert min(f) >= 1
        assert max(f) <= m
        assert abs(np.mean(f) - m / len(owners)) < 0.12


@pytest.fixture(scope="module")
def family(spark):
    return ExplicitSets(spark.createDataFrame(SETS, "set_id long, elem long").cache())


def ops_of(spark, *lists):
    return spark.createDataFrame([(o, s) for o, sets in enumerate(lists) for s in sets], "op_id long, set_id long")


@pytest.mark.parametrize("mode", ["lookup", "gamma", "gamma_arrow", "degree"])
def test_union_law(spark, family, mode):
    ops = ops_of(spark, [1, 2, 3], [1], [8, 9], [1, 9])
    quota = spark.createDataFrame([(i, 1500) for i in range(4)], "op_id long, k long")
    s = family.sample(ops, quota, 5, mode).cache()
    assert s.filter("op_id = 2").count() == 0  # only empty sets
    for op, cells in ((0, 5), (1, 4), (3, 4)):
        counts = s.filter(F.col("op_id") == op).groupBy("elem").count()
        assert counts.count() == cells
        assert chi_square_uniform(counts, cells) < chi_square_limit(cells - 1)


def test_acceptance_rate_and_estimates(spark, family):
    ops = ops_of(spark, [1, 2, 3])
    x = family.exact(ops).first()
    assert (x["m"], x["total"], x["distinct"]) == (3, 8, 5)
    t = accept(family.trials(ops, spark.createDataFrame([(0, 8000)], "op_id long, k long"), 3, 1), 3).cache()
    rate = t.agg(F.avg(F.col("accepted").cast("int"))).first()[0]
    assert abs(rate - 5 / 8) < 0.03
    t = coverage_steps(t, 9).cache()
    for how in ("gamma", "degree", "rate", "coverage"):
        e = estimate_union_size(t, F.lit(8), how).first()
        assert abs(e["estimate"] - 5) < 5 * e["std_error"]


def test_lookups_end_at_the_first_owner(spark, family):
    """Probes are lookups made: with equal sets the first one asked owns the element, with disjoint ones all are asked."""
    sets = ExplicitSets(spark.createDataFrame([(s, e) for s in range(16) for e in range(20)] + [(100 + s, 100 * s + e) for s in range(16) for e in range(20)], "set_id long, elem long"))
    ops = ops_of(spark, list(range(16)), list(range(100, 116)))
    t = sets.judged(ops, spark.createDataFrame([(0, 200), (1, 200)], "op_id long, k long"), 3, 1).groupBy("op_id").agg(F.min("probes").alias("lo"), F.max("probes").alias("hi"), F.avg(F.col("accepted").cast("int")).alias("rate")).collect()
    got = {r["op_id"]: r for r in t}
    assert (got[0]["lo"], got[0]["hi"]) == (1, 1)
    assert (got[1]["lo"], got[1]["hi"], got[1]["rate"]) == (15, 15, 1.0)
    asked = sets.owns(spark.createDataFrame([(1, 3), (1, 30), (101, 103)], "set_id long, elem long")).collect()
    assert {(r["set_id"], r["elem"]): r["owned"] for r in asked} == {(1, 3): True, (1, 30): False, (101, 103): True}


def test_disjointness_reduction(spark):
    sets = spark.createDataFrame([(1, 1), (1, 2), (2, 2), (2, 3), (3, 4)], "set_id long, elem long")
    inst = disjointness_instance(sets, SchemaGraph.of({"AX": "AX", "XB": "XB"}), "AB", ["A", "X", "B"])
    assert [disjoint(inst, "AB", ["A", "X", "B"], a, b) for a, b in ((1, 2), (1, 3), (2, 3))] == [False, True, True]
    assert inst.full_join().count() == 7


def test_predicates():
    assert Dnf.from_predicate("a IN (1, 2) AND (b = 'x' OR a = 1)").disjuncts == ((("a", 1), ("b", "x")), (("a", 1),), (("a", 2), ("b", "x")))
    assert Dnf.from_predicate("a = 1 OR a = 1").simplified().disjuncts == ((("a", 1),),)
    assert Dnf.of({"a": 1}, {"a": 1, "b": 2}).simplified().disjuncts == ((("a", 1),),)
    with pytest.raises(ValueError, match="can't read"):
        Dnf.from_predicate("a = 1 b = 2")
    assert Dnf.from_predicate("a = 'it''s = b' or b=-3").disjuncts == ((("a", "it's = b"),), (("b", -3),))
    for bad in ("a != 'x'", "a <= 8", "a > 8", "a <> 3", "a = 1.5", "a = b", "a", "a =", "a IN 1", "a IN (1", "(a = 1", "a = 1)", "NOT a = 1", "= 1", "a == 1", "a = 3x", "", "a = 'x"):
        with pytest.raises(ValueError):
            Dnf.from_predicate(bad)
    with pytest.raises(ValueError, match="more than"):
        Dnf.from_predicate("(a = 1 OR b = 1) AND (c = 1 OR d = 1)", 3)


@pytest.mark.parametrize("chunk", [3, 100])
def test_sets_are_chosen_by_size(spark, monkeypatch, chunk):
    """Also where an operation has more sets than a chunk; empty sets count in m and are never drawn."""
    monkeypatch.setattr("joinsampler.operators.union.CHUNK", chunk)
    sizes = spark.createDataFrame([(0, i, i % 5) for i in range(10)] + [(1, 3, 0)], "op_id long, set_id long, size long")
    trials = spark.range(4000).selectExpr("id % 2 as op_id", "id as trial")
    got = choose_set(trials, sizes, 5).groupBy("op_id", "set_id", "m").count().collect()
    assert {(r["op_id"], r["m"]) for r in got} == {(0, 10)} and sum(r["count"] for r in got) == 2000
    assert {r["set_id"] for r in got} == {i for i in range(10) if i % 5}
    assert all(abs(r["count"] - 100 * (r["set_id"] % 5)) < 5 * (100 * (r["set_id"] % 5)) ** 0.5 for r in got)


def test_bound_of_an_estimate_when_all_trials_agree(spark):
    """Of 10,000 pairs 10 are shared by two of three sets and no trial has met one: the standard error is 0, the union is smaller."""
    t = spark.range(4000).select(F.lit(0).alias("op_id"), F.lit(3).alias("m"), F.lit(3).alias("gamma"), F.lit(True).alias("accepted"))
    e = estimate_union_size(t, F.lit(10_000)).first()
    assert (e["estimate"], e["std_error"]) == (10_000, 0)
    assert 5 <= e["bound"] < 100
    mixed = t.withColumn("gamma", F.when(F.rand(1) < 0.5, 3).otherwise(1))
    e = estimate_union_size(mixed, F.lit(10_000)).first()
    assert 5 * e["std_error"] < e["bound"] < 8 * e["std_error"]
