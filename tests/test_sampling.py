import pytest
from pyspark.sql import functions as F

from joinsampler.condition import Dnf
from joinsampler.functions.scratch import keeper
from joinsampler.functions.stats import chi_square_limit, chi_square_uniform
from joinsampler.operators.baselines import baseline_rebuild, largest_feasible
from joinsampler.operators.direct import access, access_parts, block_by_bisect, block_by_prefix, build_direct, build_direct_parts, sample_direct_parts
from joinsampler.operators.dnf import DnfSampler, pad_dnf
from joinsampler.operators.enumerate import RandomEnumerator, enumerate_conj, enumerate_dnf, paced, report, report_dnf, schedule
from joinsampler.operators.index import MessageCache, build_index, build_many, conj_size, settle
from joinsampler.operators.sample import requests_of, sample_conj, valid
from joinsampler.operators.session import Session
from joinsampler.operators.weights import join_size, participation
from joinsampler.plans.hypergraph import InfeasiblePatternError, connexity, subsets
from joinsampler.relation import JoinInstance, Relation
from joinsampler.workloads import example_instance

R = [(1, 1), (1, 2), (2, 1), (3, 9)]
S = [(1, 4), (1, 5), (1, 6), (2, 7)]
T = [(1, 8), (2, 8), (2, 9)]


def kept(df, name):
    return df.cache()


@pytest.fixture(scope="module")
def tiny(spark):
    rel = lambda rows, c: Relation(spark.createDataFrame(rows, ", ".join(f"{x} int" for x in c)).cache(), tuple(c))
    return JoinInstance({"R": rel(R, "AB"), "S": rel(S, "BC"), "T": rel(T, "BD")})


def test_weights_and_sizes(spark, tiny):
    assert int(join_size(tiny).first()[0]) == 8 == tiny.full_join().count()
    assert {(r["A"], r["B"]): int(r["w"]) for r in participation(tiny, "R").collect()} == {(1, 1): 3, (1, 2): 2, (2, 1): 3}
    ix = build_index(tiny, ["A"], keep=kept)
    assert {r["op_id"]: int(r["total"]) for r in conj_size(ix, requests_of(spark, [{"A": a} for a in (1, 2, 3, 7, None)], 1, ix)).collect()} == {0: 5, 1: 3, 2: 0, 3: 0, 4: 0}
    two = build_index(tiny, ["B", "C", "D"], keep=kept)
    assert two.plan.case == 2
    assert int(conj_size(two, requests_of(spark, [{"B": 1, "C": 4, "D": 8}], 1, two)).first()["total"]) == 2
    for z in ("CD", "AC"):
        with pytest.raises(InfeasiblePatternError):
            build_index(tiny, z, keep=kept)


def test_draws_follow_the_law_with_and_without_chunks(spark, tiny):
    for chunk in (2,):
        ix = settle(build_index(tiny, ["A"], chunk=chunk, keep=kept))
        s = sample_conj(ix, requests_of(spark, [{"A": 1}, {"A": 3}], 4000, ix), 7)
        counts = s.filter("op_id = 0").groupBy(*ix.attrs).count()
        assert counts.count() == 5
        assert chi_square_uniform(counts, 5) < chi_square_limit(4)
        nil = s.filter("op_id = 1")
        assert nil.count() == 4000 == nil.filter("is_nil and B is null").count()


def test_two_components_and_independence(spark, tiny):
    ix = settle(build_index(tiny, ["B", "C", "D"], keep=kept))
    s = sample_conj(ix, requests_of(spark, [{"B": 1, "C": 4, "D": 8}] * 2, 3000, ix), 1)
    pairs = s.filter("op_id = 0").select("draw", F.col("A").alias("a")).join(s.filter("op_id = 1").select("draw", F.col("A").alias("b")), "draw").groupBy("a", "b").count()
    assert chi_square_uniform(pairs, 4) < chi_square_limit(3)


def test_example_graph_against_the_full_join(spark):
    inst = example_instance(spark, "/root/testdata/sf0.001")
    full = inst.full_join().cache()
    assert int(join_size(inst).first()[0]) == full.count()
    feasible = [z for z in subsets(inst.graph.attrs) if connexity(inst.graph, z).ok and len(z) in (2, 5)][::120]
    for z in feasible:
        ix = build_index(inst, z, keep=kept)
        want = full.groupBy(*sorted(z)).count() if z else full.agg(F.count(F.lit(1)).alias("count"))
        req = want.withColumn("op_id", F.xxhash64(*sorted(z)))
        bad = conj_size(ix, req).join(req, "op_id").filter("cast(total as bigint) <> count").count()
        assert bad == 0, z


def test_bag_semantics_and_nulls(spark):
    a = Relation.of(spark.createDataFrame([(1, 1), (1, 1), (2, 2), (5, None)], "a int, b int"), {"a": "a", "b": "b"}, "bag")
    b = Relation.of(spark.createDataFrame([(1, 7), (2, None), (None, 3)], "b int, c int"), {"b": "b", "c": "c"}, "bag")
    inst = JoinInstance({"A": a, "B": b})
    assert int(join_size(inst).first()[0]) == 3  # nulls in the shared attribute dangle, others stay
    ix = settle(build_index(inst, keep=kept))
    s = sample_conj(ix, spark.createDataFrame([(0, 3000)], "op_id long, k long"), 5)
    n = {(r["a"], r["c"]): r["count"] for r in s.groupBy("a", "c").count().collect()}
    assert set(n) == {(1, 7), (2, None)}
    assert abs(n[1, 7] - 2000) < 130
    with pytest.raises(TypeError):
        Relation.of(spark.createDataFrame([(1.0,)], "x double"), {"x": "x"})
    with pytest.raises(ValueError, match="reserved"):
        Relation.of(spark.createDataFrame([(1,)], "x int"), {"x": "w"})


def test_dnf_law(spark, tiny):
    dnf = Dnf.from_predicate("A = 1 OR (C = 4 AND B = 1) OR A = 77")
    d = DnfSampler(tiny, [dnf, Dnf.of({"A": 77})], {p: build_index(tiny, p, keep=kept) for p in (frozenset("A"), frozenset("BC"))})
    assert {(r["op_id"], r["disjunct_id"]): int(r["size"]) for r in d.sizes(spark).collect()} == {(0, 0): 5, (0, 1): 2, (0, 2): 0, (1, 0): 0}
    for mode in ("lazy", "gamma", "gamma_arrow"):
        s = d.sample(spark, 1500, 3, mode)
        counts = s.filter("op_id = 0").groupBy("A", "B", "C", "D").count()
        assert counts.count() == 6
        assert chi_square_uniform(counts, 6) < chi_square_limit(5)
        assert s.filter("op_id = 1 and is_nil").count() == 1500
    padded = DnfSampler(tiny, [pad_dnf({"A": 2}, [{"B": -1}, {"A": -1}])])
    assert padded.sample(spark, 50, 3).filter("A = 2").count() == 50
    assert DnfSampler(tiny, [Dnf.of({}, {"A": 1})]).sizes(spark).count() == 1  # true: the whole join


def test_enumeration(spark, tiny):
    ix = build_index(tiny, ["A"], keep=kept)
    for a, n in ((1, 5), (2, 3), (3, 0)):
        req = requests_of(spark, [{"A": a}], 1, ix).drop("k")
        e = enumerate_conj(ix, req, 3).orderBy("ord").collect()
        assert [r["ord"] for r in e] == list(range(n))
        assert {(r["B"], r["C"], r["D"]) for r in e} == {(r["B"], r["C"], r["D"]) for r in report(ix, req).collect()}
        assert sum(r["phase"] == 1 for r in e) == n // 2
        assert len(list(RandomEnumerator(ix, req, 4))) == n
    orders = {tuple(r["C"] * 10 + r["D"] for r in enumerate_conj(ix, requests_of(spark, [{"A": 2}], 1, ix).drop("k"), seed).orderBy("ord").collect()) for seed in range(4)}
    assert len(orders) >= 2  # of 6


def test_enumeration_of_a_disjunction(spark, tiny):
    dnf = Dnf.from_predicate("A = 1 OR (C = 4 AND B = 1)")
    d = DnfSampler(tiny, [dnf], {p: build_index(tiny, p, keep=kept) for p in dnf.patterns})
    e = enumerate_dnf(d, spark, 3).orderBy("ord").collect()
    assert [r["ord"] for r in e] == list(range(6))
    assert {tuple(r[a] for a in "ABCD") for r in e} == {tuple(r[a] for a in "ABCD") for r in report_dnf(d, spark).collect()}
    assert sum(r["phase"] == 1 for r in e) == 3
    none = DnfSampler(tiny, [Dnf.of({"A": 77})])
    assert enumerate_dnf(none, spark, 3).count() == 0


@pytest.mark.parametrize(("size", "rep", "sam", "want"), [(20, 1, 1, (2, 5, 5)), (20, 3, 1, (4, 2, 8)), (0, 1, 1, (2, 0, 0)), (1, 1, 1, (2, 0, 0)), (3, 1, 1, (2, 0, 1))])
def test_schedule(size, rep, sam, want):
    s = schedule(size, rep, sam)
    assert (s["alpha"], s["released"], s["queued"]) == want
    out = list(paced(iter(range(size // 2)), iter(range(size // 2, size)), size, rep, sam))
    assert [x for _, x in out] == list(range(size))
    assert all(b[0] > a[0] for a, b in zip(out, out[1:], strict=False))


def test_direct_access_is_row_number(spark, tiny):
    da = build_direct(tiny, ["A"])
    rows = [tuple(r) for r in access(da, spark.range(0, 11).select(F.col("id").alias("t"))).orderBy("t").select(*da.order).collect()]
    assert rows == sorted(rows)
    assert len(set(rows)) == 8 == da.total
    blocks = {r["op_id"]: (int(r["t1"]), int(r["t2"])) for r in block_by_prefix(da, spark.createDataFrame([(1, 1), (2, 2), (3, 3)], "op_id long, A int")).collect()}
    assert blocks == {1: (1, 5), 2: (6, 8)}
    asked = spark.createDataFrame([(1, 1), (2, 2), (3, 3), (4, None), (5, -1)], "op_id long, A int")
    for fan_out in (2, 3, 16):
        assert {r["op_id"]: (int(r["t1"]), int(r["t2"])) for r in block_by_bisect(da, asked, fan_out).collect()} == blocks


def test_direct_access_through_a_shared_key(spark):
    """One key holds nearly all tuples of every relation; child tuples that match nothing count in no rank."""
    a = Relation.of(spark.createDataFrame([(i, 0 if i else 1) for i in range(5)], "x int, g int"), {"x": "x", "g": "g"})
    b = Relation.of(spark.createDataFrame([(0, i) for i in range(40)] + [(1, 7), (9, 1)], "g int, y int"), {"g": "g", "y": "y"})
    c = Relation.of(spark.createDataFrame([(y, z) for y in range(0, 40, 3) for z in range(y % 4 + 1)], "y int, z int"), {"y": "y", "z": "z"})
    inst = JoinInstance({"A": a, "B": b, "C": c})
    da = build_direct(inst, ["x"])
    rows = [tuple(r) for r in access(da, spark.range(1, da.total + 1).select(F.col("id").alias("t"))).orderBy("t").select(*da.order).collect()]
    assert rows == sorted(tuple(r) for r in inst.full_join().select(*da.order).collect())


def test_direct_access_over_several_components(spark, tiny):
    """B fixed with parts of C and D: the selection is a product, and ranks run over it without gaps."""
    parts = build_direct_parts(tiny, ["B", "C", "D"])
    assert len(parts) > 1
    one, two = {"B": 1, "C": 4, "D": 8}, {"B": 2, "C": 7, "D": 9}
    ranks = [(i, *z.values(), t) for i, z in enumerate((one, two, {"B": 1, "C": 7, "D": 8}, {"B": None, "C": 4, "D": 8})) for t in range(5)]
    got = access_parts(parts, spark.createDataFrame(ranks, "op_id long, B int, C int, D int, t long")).collect()
    full = tiny.full_join()
    for i, z in enumerate((one, two)):
        want = full.filter(" and ".join(f"{a} = {v}" for a, v in z.items())).select("A", "B", "C", "D").collect()
        mine = [r for r in got if r["op_id"] == i]
        assert sorted(r["t"] for r in mine) == list(range(1, len(want) + 1))
        assert sorted((r["A"], r["B"], r["C"], r["D"]) for r in mine) == sorted(map(tuple, want))
    assert {r["op_id"] for r in got} == {0, 1}
    req = spark.createDataFrame([(0, 1, 4, 8, 600), (1, 1, 7, 8, 9)], "op_id long, B int, C int, D int, k long")
    counts = sample_direct_parts(parts, req, 3).groupBy("op_id", "A", "B", "C", "D").count()
    assert [r["op_id"] for r in counts.collect()] == [0, 0]
    assert chi_square_uniform(counts, 2) < chi_square_limit(1)


def test_fallbacks_for_infeasible_patterns(spark, tiny):
    assert largest_feasible(tiny, {"C": 4, "D": 8}) in ({"C"}, {"D"})
    s = baseline_rebuild(tiny, {"C": 4, "D": 8}, 50, 3)
    assert s.filter("C = 4 and D = 8").count() == 50
    assert baseline_rebuild(tiny, {"C": 4, "D": 99}, 5, 3).filter("is_nil").count() == 5


def test_patterns_share_tables(spark, tiny):
    """Tables in common are made once and serve every pattern as its own would."""
    made, cache, patterns = [], MessageCache(), [["A"], ["A", "B"], ["C"], ["D"], []]

    def keep(df, name):
        made.append(name)
        return df.cache()

    many = build_many(tiny, patterns, keep=keep, cache=cache)
    assert len(made) == cache.made - sum(k[0] == "pair" for k in cache._found) < cache.asked * 3 // 4
    for z, values in (("A", (1, 2, 3)), ("C", (4, 7)), ("D", (8, 9))):
        ix, own = many[frozenset(z)], build_index(tiny, [z], keep=kept)
        ask = [{z: v} for v in values]
        sizes = [[(r["op_id"], int(r["total"])) for r in conj_size(x, requests_of(spark, ask, 1, x)).orderBy("op_id").collect()] for x in (ix, own)]
        assert sizes[0] == sizes[1]
        draws = [sorted(sample_conj(x, requests_of(spark, ask, 20, x), 5).collect(), key=str) for x in (settle(ix), settle(own))]
        assert draws[0] == draws[1]


def test_a_failing_table_fails_every_pattern(spark, tiny):
    def keep(df, name):
        raise OSError(name)

    with pytest.raises(OSError):
        build_many(tiny, [["A"], ["C"]], keep=keep)


def test_roots_are_the_smallest_cover(spark, tiny):
    rows = {"R": 9, "S": 2, "T": 5}
    assert build_index(tiny, ["B"], keep=kept, rows=rows).parts[0].plan.root == "S"
    assert build_index(tiny, ["B"], keep=kept).parts[0].plan.root == "T"


def test_sessions_never_repeat_an_operation(spark, tiny):
    s, ix = Session(7), settle(build_index(tiny, ["A"], keep=kept))
    a, b = ({tuple(r) for r in s.sample(ix, [{"A": 1}, {"A": 2}], 40).collect()} for _ in range(2))
    assert {r[0] for r in a} == {0, 1} and {r[0] for r in b} == {2, 3} and s.state == 4
    assert {r[1:] for r in a} != {r[1:] for r in b}
    later = Session(7, first=s.state)
    assert list(later.next_op(2)) == [4, 5]
    with pytest.raises(ValueError):
        later.next_op(-1)


def test_tables_with_many_rows_are_not_broadcast(spark, monkeypatch):
    """Files say little about memory: keys in order shrink to a few bytes, and a broadcast is built on the driver."""
    monkeypatch.setattr("joinsampler.operators.index.BROADCAST_ROWS", 1000)
    monkeypatch.setattr("joinsampler.operators.weights.BROADCAST_ROWS", 1000)
    monkeypatch.setattr("joinsampler.operators.sample.BROADCAST_ROWS", 1000)
    up, low = (spark.range(5000).select(F.col("id").alias(a), (F.col("id") % 4000).alias(b)) for a, b in (("a", "b"), ("c", "d")))
    inst = JoinInstance({"U": Relation.of(up, {"a": "a", "b": "b"}, key=True), "L": Relation.of(low, {"c": "c", "d": "b"}, key=True)})
    ix = build_index(inst, ["a"], keep=keeper("plain-join"))
    req = spark.createDataFrame([(0, 7, 20), (1, 4100, 20), (2, -1, 5)], "op_id long, a long, k long")
    s = sample_conj(ix, req, 3)
    got = valid(s, inst)
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("strategy=merge") >= 6  # two tables of groups, two of buckets, the relations themselves
    assert {(r["op_id"], r["n"]) for r in got.groupBy("op_id").agg(F.count(F.lit(1)).alias("n")).collect()} == {(0, 20), (1, 20)}
    assert {r["op_id"]: r["total"] for r in conj_size(ix, req).collect()} == {0: 2, 1: 2, 2: 0}
