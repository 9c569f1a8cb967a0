"""Queries over the sampling methods. Where draws are random, both sides report sizes and counts of what must hold."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..condition import Dnf
from ..functions.rng import BIG
from ..functions.scratch import keeper, materialize
from ..functions.stats import chi_square_limit, chi_square_uniform
from ..operators import baselines as B
from ..operators.alias import alias_mass, build_alias, draw_cumulative, weighted_sample
from ..operators.direct import access, block_by_bisect, block_by_prefix, build_direct, build_direct_parts, sample_direct, sample_direct_parts
from ..operators.dnf import DnfSampler, degree_by_pattern, pad_dnf
from ..operators.enumerate import RandomEnumerator, enumerate_conj, enumerate_dnf, report, report_dnf, schedule_table
from ..operators.estimate import approx_aggregates, attach_payload, selectivity
from ..operators.hardness import disjoint, disjointness_instance
from ..operators.index import all_sizes, build_index, build_many, conj_size, load_index, save_index, settle
from ..operators.refresh import LiveIndex
from ..operators.sample import sample_conj, sample_distinct, valid
from ..operators.union import ExplicitSets, accept, coverage_steps, estimate_union_size, first_accepted
from ..operators.weights import join_size, participation, weighted_nodes
from ..plans.hypergraph import SchemaGraph, all_join_trees, build_join_tree, components, explain_patterns, find_z_path
from ..plans.planner import plan_component
from ..relation import JoinInstance, Relation
from ..sources.tables import load
from ..workloads import ALL, EXAMPLE, PATTERNS, instance, supplier_parts
from .registry import Registry

q = Registry()

#: The workloads as SQL joins, for the oracles.
J = {
    "w1": "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey",
    "w2": "supplier JOIN customer ON s_nationkey = c_nationkey JOIN orders ON o_custkey = c_custkey",
    "w3": "(SELECT DISTINCT l_orderkey AS ok1, l_partkey AS pk FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey AS ok2, l_partkey AS pk FROM lineitem) b USING (pk)",
    "w4": "events JOIN orders ON user_id = o_custkey",
    "w5": "documents JOIN labels USING (doc_id)",
    "w6": "documents a JOIN documents b ON a.source = b.source",
    "w7": "conversations a JOIN conversations b ON a.conv_id = b.conv_id",
    "w8": "embeddings a JOIN embeddings b ON a.label = b.label",
    "w10": "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey",
}


def _ask(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def _union(dfs: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, dfs)


def _case(rows: list[tuple]) -> str:
    lit = lambda v: "NULL" if v is None else str(v).lower() if isinstance(v, bool) else str(v) if isinstance(v, int) else f"'{v}'"
    return ", ".join("(" + ", ".join(map(lit, r)) + ")" for r in rows)


# feasibility -------------------------------------------------------------------------------------------------
_EX3 = [("", True), ("E", True), ("A,E", False), ("A,C,E", True), ("A,C,E,H", True), ("A,C,E,H,I", False), ("A,C,E,F,H", True)]


def _asked(spark: SparkSession, sf_dir: str, asks: list, decide, schema: str) -> DataFrame:
    """What ``decide`` (run in tasks) has to say of each of ``asks``, with the orders whose key asks it as ``requests``."""
    n = load(spark, sf_dir, "orders").groupBy(F.pmod(F.col("o_orderkey"), F.lit(len(asks))).alias("at")).agg(F.count(F.lit(1)).alias("requests"))
    return n.select(F.explode(F.udf(lambda at: decide(asks[at]), f"array<struct<{schema}>>")("at")).alias("r"), "requests").select("r.*", "requests")


def _asked_sql(rows: list[tuple], names: str, asks: list[int]) -> str:
    """The same with the answers as ``rows``; ``asks``: the number of the ask that each row answers."""
    return f"SELECT {names}, requests FROM (VALUES {_case([(a, *r) for a, r in zip(asks, rows, strict=True)])}) t(ask, {names}) JOIN (SELECT o_orderkey % {max(asks) + 1} AS ask, count(*) AS requests FROM orders GROUP BY 1) USING (ask)"


@q(_asked_sql(_EX3, "z, feasible", list(range(len(_EX3)))))
def g_connexity_example3(spark, sf_dir):
    g = SchemaGraph.of(EXAMPLE)
    return _asked(spark, sf_dir, ["", "E", "AE", "ACE", "ACEH", "ACEHI", "ACEHF"], lambda z: [r[:2] for r in explain_patterns(g, [z])], "z:string,feasible:boolean")


_TPCH = [("w1", p, p not in ("op,seg", "rf,seg", "ok,seg")) for p in (",".join(sorted(z)) for z in PATTERNS["w1"])]
for _w, _bad in (("w2", ("n,op,seg", "op,sk")), ("w3", ("ok1,ok2",)), ("w4", ("et,op",)), ("w5", ("lang,ql",)), ("w6", ("lang1,lang2",)), ("w7", ("r1,r2",)), ("w8", ("v1,v2",)), ("w10", ("br,seg", "crn,seg"))):
    _TPCH += [(_w, p, p not in _bad) for p in (",".join(sorted(z)) for z in PATTERNS[_w])]


@q(_asked_sql(_TPCH, "workload, z, feasible", list(range(len(_TPCH)))))
def g_connexity_tpch(spark, sf_dir):
    graphs = {w: SchemaGraph.of({e: cols.values() for e, (_, cols, _) in ALL[w].items()}) for w in PATTERNS}
    asks = [(w, z) for w, zs in PATTERNS.items() for z in zs]
    return _asked(spark, sf_dir, asks, lambda a: [(a[0], *r[:2]) for r in explain_patterns(graphs[a[0]], [a[1]])], "workload:string,z:string,feasible:boolean")


@q(_asked_sql([("ABC", "A,C"), ("CDE", "C,E"), ("EFJ", "E,F"), ("EGH,GI", "E,H")], "nodes, z", [0] * 4))
def g_components_example15(spark, sf_dir):
    t = build_join_tree(SchemaGraph.of(EXAMPLE))
    return _asked(spark, sf_dir, ["ACEHF"], lambda z: [(",".join(sorted(c.nodes)), ",".join(sorted(c.z))) for c in components(t, z)], "nodes:string,z:string")


@q(_asked_sql([("A,C,E,H,I", 3), ("A,E", 3)], "z, path_length", [0, 1]))
def g_witness_paths(spark, sf_dir):
    g = SchemaGraph.of(EXAMPLE)
    return _asked(spark, sf_dir, ["ACEHI", "AE"], lambda z: [(",".join(z), len(find_z_path(g, z)))], "z:string,path_length:int")


@q(" UNION ALL ".join(f"SELECT '{e}' AS edge, 4 AS core_edges, count(*) AS live FROM {t} WHERE {' AND '.join(f'{c} IS NOT NULL' for c in cols)}" for e, (t, cols, _) in ALL["w9"].items()))
def g_cyclic_refused(spark, sf_dir):
    """The relations that make a join cyclic, with their rows that could meet others."""
    inst = instance(spark, sf_dir, "w9")
    core = inst.graph.core()
    return _union([inst.relations[e].df.dropna().agg(F.lit(e).alias("edge"), F.lit(len(core)).alias("core_edges"), F.count(F.lit(1)).alias("live")) for e in core])


# alias -------------------------------------------------------------------------------------------------------
_W2W = """WITH o AS (SELECT o_custkey AS ck, count(*) AS w FROM orders GROUP BY 1), c AS (SELECT c_nationkey AS n, c_custkey AS ck, w FROM customer JOIN o ON c_custkey = ck)
SELECT n, ck, CAST(w * count(*) OVER (PARTITION BY n) AS BIGINT) AS mass FROM c"""


@q(_W2W)
def alias_mass_w2(spark, sf_dir):
    c, o = load(spark, sf_dir, "customer"), load(spark, sf_dir, "orders")
    rows = c.join(o.groupBy("o_custkey").agg(F.count(F.lit(1)).alias("w")), c.c_custkey == o.o_custkey).select(F.col("c_nationkey").alias("n"), F.col("c_custkey").alias("ck"), "w")
    alias, _ = build_alias(rows, ["n"], ["ck"])
    return alias_mass(alias, ["n"]).select("n", F.col("item.ck").alias("ck"), F.col("mass").cast("long"))


@q("WITH g AS (SELECT CAST(p_size AS BIGINT) AS w, p_partkey FROM part) SELECT count(*) AS items, CAST(sum(w) AS BIGINT) AS total, 0 AS wrong FROM g")
def alias_mass_chunked(spark, sf_dir):
    p = load(spark, sf_dir, "part").select("p_partkey", F.col("p_size").cast("long").alias("w"))
    alias, groups = build_alias(p, [], ["p_partkey"], chunk=100)
    own = alias.filter("_no >= 0").select("_no", "_n").distinct()
    m = alias_mass(alias, []).join(own, "_no").join(p, F.col("item.p_partkey") == F.col("p_partkey"))
    return m.agg(F.count(F.lit(1)).alias("items"), F.sum("w").alias("total"), F.sum((F.col("mass") != F.col("w") * F.col("_n")).cast("int")).cast("int").alias("wrong"))


@q("SELECT CAST(count(*) AS BIGINT) AS sizes, 5000 AS draws, true AS uniform FROM (SELECT DISTINCT p_size FROM part)")
def weighted_sample_check(spark, sf_dir):
    p = load(spark, sf_dir, "part").groupBy("p_size").agg(F.count(F.lit(1)).alias("w"))
    s = weighted_sample(p, ["p_size"], "w", 5000, seed=11)
    met = p.join(s.groupBy("p_size").agg(F.count(F.lit(1)).alias("o")), "p_size", "left").fillna(0, ["o"])
    t = p.agg(F.sum("w").alias("w_all"))
    met = met.crossJoin(F.broadcast(t)).withColumn("e", F.col("w") * 5000 / F.col("w_all"))
    return met.agg(F.count(F.lit(1)).alias("sizes"), F.sum("o").cast("int").alias("draws"), F.sum((F.col("o") - F.col("e")) ** 2 / F.col("e")).alias("x2")).select("sizes", "draws", (F.col("x2") < F.lit(chi_square_limit(49))).alias("uniform"))


# weights, sizes ------------------------------------------------------------------------------------------------
@q("SELECT p_brand AS brand, CAST(40 AS BIGINT) AS k, CAST(0 AS BIGINT) AS outside FROM part WHERE p_size > 0 GROUP BY 1")
def cumulative_sample_part(spark, sf_dir):
    part = load(spark, sf_dir, "part").select(F.col("p_brand").alias("brand"), F.col("p_partkey").alias("pk"), F.col("p_size").alias("w"))
    probes = part.filter("w > 0").select("brand").distinct().withColumn("draw", F.explode(F.sequence(F.lit(0), F.lit(39))))
    s = draw_cumulative(part, ["brand"], ["pk"], "w", probes, 5, [F.col("brand"), F.col("draw")], "item")
    own = part.filter("w > 0").select("brand", F.col("pk").alias("own"))
    got = s.join(own.withColumnRenamed("brand", "_b"), (F.col("item.pk") == F.col("own")) & (F.col("brand") == F.col("_b")), "left")
    return got.groupBy("brand").agg(F.count(F.lit(1)).alias("k"), F.sum(F.col("own").isNull().cast("long")).alias("outside"))


def _sizes_sql(names: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT '{w}' AS workload, CAST(count(*) AS BIGINT) AS join_size FROM {J[w]}" for w in names)


def _size_query(names: list[str]):
    def run(spark, sf_dir):
        return _union([join_size(instance(spark, sf_dir, w)).select(F.lit(w).alias("workload"), F.col("join_size").cast("long")) for w in names])

    return run


for _names in (["w1"], ["w2"], ["w3"], ["w4"], ["w5", "w6", "w7", "w8"], ["w10"]):
    q(_sizes_sql(_names), f"join_size_{'_'.join(_names)}")(_size_query(_names))


@q(f"SELECT c_custkey AS ck, c_nationkey AS n, c_mktsegment AS seg, CAST(count(*) AS BIGINT) AS w FROM {J['w2']} GROUP BY ALL")
def participation_w2(spark, sf_dir):
    return participation(instance(spark, sf_dir, "w2"), "CU").select("ck", "n", "seg", F.col("w").cast("long"))


def _weights(name: str, edge: str):
    def run(spark, sf_dir):
        inst = instance(spark, sf_dir, name)
        comp = plan_component(inst.tree, list(inst.relations), (), edge)
        n = weighted_nodes(inst, comp)[edge]
        return n.select(*comp.node(edge).attrs, F.col("w").cast("long"))

    return run


q(f"SELECT c_custkey AS ck, c_nationkey AS cn, c_mktsegment AS seg, CAST(count(*) AS BIGINT) AS w FROM {J['w1']} GROUP BY ALL", "subjoin_weights_w1")(_weights("w1", "CU"))
q(f"SELECT s_suppkey AS sk, s_nationkey AS n, CAST(count(*) AS BIGINT) AS w FROM {J['w2']} GROUP BY ALL", "subjoin_weights_w2")(_weights("w2", "SU"))
q(f"SELECT r_regionkey AS cr, r_name AS crn, CAST(count(*) AS BIGINT) AS w FROM {J['w10']} GROUP BY ALL", "subjoin_weights_w10")(_weights("w10", "RE"))


@q(f"SELECT c_mktsegment AS seg, CAST(count(*) AS BIGINT) AS total FROM {J['w1']} GROUP BY 1")
def conj_size_w1_seg(spark, sf_dir):
    return all_sizes(build_index(instance(spark, sf_dir, "w1"), ["seg"])).select("seg", F.col("total").cast("long"))


@q(f"""SELECT r.op_id, CAST(count(x.n) AS BIGINT) AS total FROM (SELECT DISTINCT o_custkey AS op_id, c_nationkey AS n, c_custkey AS ck, o_orderpriority AS op FROM orders JOIN customer ON o_custkey = c_custkey WHERE o_orderpriority = '1-URGENT') r
LEFT JOIN (SELECT c_nationkey AS n, c_custkey AS ck, o_orderpriority AS op FROM {J["w2"]}) x USING (n, ck, op) GROUP BY 1""")
def conj_size_w2_case2(spark, sf_dir):
    inst = instance(spark, sf_dir, "w2")
    req = inst.relations["OR"].df.filter("op = '1-URGENT'").join(inst.relations["CU"].df, "ck").select(F.col("ck").alias("op_id"), "n", "ck", "op").distinct()
    return conj_size(build_index(inst, ["n", "ck", "op"]), req).select("op_id", F.col("total").cast("long"))


@q(f"SELECT l_orderkey * 100000 + l_partkey AS op_id, CAST(count(*) AS BIGINT) AS total FROM {J['w10']} GROUP BY l_orderkey, l_partkey, o_custkey, p_brand, c_mktsegment")
def conj_size_w10_case2(spark, sf_dir):
    inst = instance(spark, sf_dir, "w10")
    r = inst.relations
    req = r["LI"].df.select("ok", "pk").distinct().join(r["OR"].df.select("ok", "ck"), "ok").join(r["CU"].df.select("ck", "seg"), "ck").join(r["PA"].df.select("pk", "br"), "pk")
    req = req.select((F.col("ok") * 100000 + F.col("pk")).alias("op_id"), "pk", "ok", "ck", "br", "seg")
    return conj_size(build_index(inst, ["pk", "ok", "ck", "br", "seg"]), req).select("op_id", F.col("total").cast("long"))


# conjunctive sampling --------------------------------------------------------------------------------------------
def _facts(inst: JoinInstance, s: DataFrame, sizes: DataFrame, req: DataFrame, z: tuple[str, ...]) -> DataFrame:
    """op_id, size, k, nil, invalid: sizes from the index; every sample is checked against all relations and the request."""
    s = materialize(s, "samples")
    asked = req.select("op_id", *(F.col(a).alias(f"q_{a}") for a in z))
    good = valid(s.join(asked, "op_id"), inst, {a: f"q_{a}" for a in z}).groupBy("op_id").agg(F.count(F.lit(1)).alias("_good"))
    got = s.groupBy("op_id").agg(F.count(F.lit(1)).alias("k"), F.sum(F.col("is_nil").cast("int")).alias("nil"))
    out = sizes.join(got, "op_id").join(good, "op_id", "left")
    return out.select("op_id", F.col("total").cast("long").alias("size"), F.col("k").cast("long"), F.col("nil").cast("long"), (F.col("k") - F.col("nil") - F.coalesce("_good", F.lit(0))).cast("long").alias("invalid"))


def _facts_sql(conditions: list[str], join: str, k: int) -> str:
    one = "SELECT CAST({i} AS BIGINT) AS op_id, CAST(count(*) AS BIGINT) AS size, CAST({k} AS BIGINT) AS k, CAST(CASE WHEN count(*) = 0 THEN {k} ELSE 0 END AS BIGINT) AS nil, CAST(0 AS BIGINT) AS invalid FROM {j} WHERE {c}"
    return " UNION ALL ".join(one.format(i=i, k=k, j=join, c=c) for i, c in enumerate(conditions))


def _conj(name: str, z: tuple[str, ...], types: str, rows: list[tuple], k: int, where: list[str], key: str) -> None:
    def run(spark, sf_dir):
        inst = instance(spark, sf_dir, name)
        ix = build_index(inst, z, keep=keeper(key))
        req = _ask(spark, [(i, *r, k) for i, r in enumerate(rows)], f"op_id long, {types}, k long" if types else "op_id long, k long")
        return _facts(inst, sample_conj(ix, req, 42), conj_size(ix, req), req, ix.z)

    q(_facts_sql(where, J[name], k), key)(run)


_conj("w1", (), "", [()], 2000, ["true"], "sample_join_w1")
_conj("w2", (), "", [()], 2000, ["true"], "sample_join_w2")
_conj("w10", (), "", [()], 2000, ["true"], "sample_join_w10")
_conj("w1", ("seg",), "seg string", [("BUILDING",), ("NOWHERE",)], 500, ["c_mktsegment = 'BUILDING'", "false"], "sample_conj_case1_w1")
_conj("w3", ("pk",), "pk long", [(5,), (-1,), (7,)], 300, ["pk = 5", "false", "pk = 7"], "sample_conj_case1_w3")
_conj("w4", ("u",), "u long", [(8,), (-1,)], 400, ["user_id = 8", "false"], "sample_conj_case1_w4")
_conj("w1", ("ck", "op", "seg"), "ck long, op string, seg string", [(7, "1-URGENT", "MACHINERY"), (7, "1-URGENT", "HOUSEHOLD")], 200, [f"o_custkey = 7 AND o_orderpriority = '1-URGENT' AND c_mktsegment = '{s}'" for s in ("MACHINERY", "HOUSEHOLD")], "sample_conj_case2_w1")
_conj("w2", ("ck", "n", "op"), "ck long, n int, op string", [(7, n, "2-HIGH") for n in (3, 18)], 200, [f"o_custkey = 7 AND o_orderpriority = '2-HIGH' AND c_nationkey = {n}" for n in (3, 18)], "sample_conj_case2_w2")
_W10Z = {"pk": "l_partkey", "ok": "l_orderkey", "ck": "o_custkey", "br": "p_brand", "seg": "c_mktsegment"}


@q(f"""WITH j AS (SELECT n_regionkey AS op_id, {", ".join(f"{c} AS {a}" for a, c in _W10Z.items())} FROM {J["w10"]}), f AS (SELECT op_id, arg_min(j, (ok, pk)) AS j FROM j GROUP BY 1)
SELECT CAST(f.op_id AS BIGINT) AS op_id, CAST(count(*) AS BIGINT) AS size, CAST(50 AS BIGINT) AS k, CAST(0 AS BIGINT) AS nil, CAST(0 AS BIGINT) AS invalid FROM f JOIN j ON {" AND ".join(f"f.j.{a} = j.{a}" for a in _W10Z)} GROUP BY 1""")
def sample_conj_case2_w10(spark, sf_dir):
    """Seven relations; one request for each region, from the first result of the join there."""
    inst, z = instance(spark, sf_dir, "w10"), sorted(_W10Z)
    ix = build_index(inst, z, keep=keeper("case2-w10"))
    req = inst.full_join().groupBy("cr").agg(F.min(F.struct("ok", "pk", *(a for a in z if a not in ("ok", "pk")))).alias("f"))
    req = materialize(req.select(F.col("cr").cast("long").alias("op_id"), *(F.col(f"f.{a}").alias(a) for a in z), F.lit(50).cast("long").alias("k")), "requests-w10")
    return _facts(inst, sample_conj(ix, req, 42), conj_size(ix, req), req, ix.z)


@q(f"SELECT CAST(count(*) AS BIGINT) AS cells, CAST(200 * count(*) AS BIGINT) AS draws, true AS uniform, CAST(0 AS BIGINT) AS outside FROM {J['w4']} WHERE user_id = 8 AND event_type = 'click' AND o_orderpriority = '1-URGENT'")
def sample_conj_uniform_w4(spark, sf_dir):
    inst = instance(spark, sf_dir, "w4")
    ix = build_index(inst, ["u", "et", "op"], keep=keeper("uniform-w4"))
    req = _ask(spark, [(0, 8, "click", "1-URGENT")], "op_id long, u long, et string, op string")
    cells = int(conj_size(ix, req).first()["total"])
    s = sample_conj(ix, req.withColumn("k", F.lit(200 * cells).cast("long")), 5, nil_rows=False)
    counts = materialize(s.groupBy(*ix.attrs).count(), "counts")
    x2 = chi_square_uniform(counts, cells)
    outside = counts.join(report(ix, req), ix.attrs, "left_anti").count()
    return spark.createDataFrame([(cells, 200 * cells, x2 < chi_square_limit(cells - 1), outside)], "cells long, draws long, uniform boolean, outside long")


_REPLAY = """WITH r AS (SELECT p_partkey, row_number() OVER (ORDER BY p_partkey) - 1 AS b, count(*) OVER () AS n FROM part WHERE p_size = 7),
d AS (SELECT range AS draw, CAST('0x' || substr(md5('3|' || 0 || '|' || range || '|0|PA|bucket'), 1, 15) AS BIGINT) AS h FROM range(50))
SELECT draw, p_partkey AS pk FROM d JOIN r ON b = h % n"""


@q(_REPLAY)
def sample_conj_replay(spark, sf_dir):
    inst = JoinInstance({"PA": Relation.of(load(spark, sf_dir, "part").filter("p_size = 7"), {"p_partkey": "pk"}, key=True)})
    ix = settle(build_index(inst))
    return sample_conj(ix, _ask(spark, [(0, 50)], "op_id long, k long"), 3, backend="portable").select("draw", "pk")


@q(f"SELECT least(CAST(count(*) AS BIGINT), 100) AS k, least(CAST(count(*) AS BIGINT), 100) AS different, CAST(0 AS BIGINT) AS invalid FROM {J['w4']} WHERE user_id = 8")
def sample_distinct_w4(spark, sf_dir):
    inst = instance(spark, sf_dir, "w4")
    ix = build_index(inst, ["u"], keep=keeper("distinct-w4"))
    req = _ask(spark, [(0, 8)], "op_id long, u long")
    s = materialize(sample_distinct(ix, req, 100, 3), "distinct")
    bad = s.count() - s.join(report(ix, req), ["op_id", *ix.attrs], "left_semi").count()
    return s.agg(F.count(F.lit(1)).alias("k"), F.countDistinct(*ix.attrs).alias("different"), F.lit(bad).cast("long").alias("invalid"))


# direct access ---------------------------------------------------------------------------------------------------
@q(f"SELECT pk, CAST(min(t) AS BIGINT) AS t1, CAST(max(t) AS BIGINT) AS t2 FROM (SELECT pk, row_number() OVER (ORDER BY pk, ok1, ok2) AS t FROM {J['w3']}) WHERE pk IN (3, 5, 7, 11, 1000) GROUP BY pk")
def da_block_w3(spark, sf_dir):
    da = build_direct(instance(spark, sf_dir, "w3"), ["pk"])
    req = _ask(spark, [(p, p) for p in (3, 5, 7, 11, 1000)], "op_id long, pk long")
    return block_by_prefix(da, req).select(F.col("op_id").alias("pk"), F.col("t1").cast("long"), F.col("t2").cast("long"))


@q(f"SELECT u, CAST(min(t) AS BIGINT) AS t1, CAST(max(t) AS BIGINT) AS t2 FROM (SELECT user_id AS u, row_number() OVER (ORDER BY user_id, event_id, event_type, o_orderkey, o_orderpriority) AS t FROM {J['w4']}) WHERE u IN (3, 8) GROUP BY u")
def da_block_bisect_w4(spark, sf_dir):
    da = build_direct(instance(spark, sf_dir, "w4"), ["u"])
    req = _ask(spark, [(p, p) for p in (3, 8, -4)], "op_id long, u long")
    return block_by_bisect(da, req).select(F.col("op_id").alias("u"), F.col("t1").cast("long"), F.col("t2").cast("long"))


def _ends(da, inst: JoinInstance, cols: list[str]) -> DataFrame:
    """The first and the last result of every selection that has any, by direct access at the ends of its block."""
    z = list(da.plan.z)
    asked = inst.relations[da.plan.root].df.select(*z).distinct().withColumn("op_id", F.xxhash64(*z))
    blocks = block_by_prefix(da, asked)
    ranks = blocks.select(F.explode(F.array(F.col("t1").cast("long"), F.col("t2").cast("long"))).alias("t")).distinct()
    return access(da, ranks).select("t", *cols)


def _ends_sql(cols: dict[str, str], z: list[str], join: str) -> str:
    by, order = ", ".join(cols[a] for a in z), ", ".join(cols.values())
    one = f"SELECT {', '.join(f'{c} AS {a}' for a, c in cols.items())}, row_number() OVER (ORDER BY {order}) AS t, row_number() OVER (PARTITION BY {by} ORDER BY {order}) AS first, count(*) OVER (PARTITION BY {by}) AS of_block FROM {join}"
    return f"SELECT t, {', '.join(cols)} FROM ({one}) WHERE first = 1 OR first = of_block"


@q(_ends_sql({"pk": "pk", "ok1": "ok1", "ok2": "ok2"}, ["pk"], J["w3"]))
def direct_access_w3(spark, sf_dir):
    inst = instance(spark, sf_dir, "w3")
    return _ends(build_direct(inst, ["pk"]), inst, ["pk", "ok1", "ok2"])


@q(_ends_sql({"u": "user_id", "eid": "event_id", "et": "event_type", "ok": "o_orderkey", "op": "o_orderpriority"}, ["u"], J["w4"]))
def direct_access_w4(spark, sf_dir):
    inst = instance(spark, sf_dir, "w4")
    da = build_direct(inst, ["u"])
    assert da.order == ["u", "eid", "et", "ok", "op"], da.order
    return _ends(da, inst, ["u", "eid", "et", "ok", "op"])


@q(f"""WITH a AS (SELECT pk, ok1, ok2, row_number() OVER (ORDER BY pk, ok1, ok2) AS t FROM {J["w3"]}), b AS (SELECT min(t) AS t1, max(t) AS t2 FROM a WHERE pk = 5),
d AS (SELECT range AS draw, t1 + CAST((CAST(CAST('0x' || substr(md5('9|0|' || range || '|bucket'), 1, 15) AS BIGINT) AS HUGEINT) * (t2 - t1 + 1)) // 1152921504606846976 AS BIGINT) AS t FROM range(40), b)
SELECT draw, pk, ok1, ok2 FROM d JOIN a USING (t)""")
def da_sample_replay_w3(spark, sf_dir):
    da = build_direct(instance(spark, sf_dir, "w3"), ["pk"])
    return sample_direct(da, _ask(spark, [(0, 5, 40)], "op_id long, pk long, k long"), 9, "portable").select("draw", "pk", "ok1", "ok2")


@q(_ends_sql({"n": "s_nationkey", "sk": "s_suppkey", "ck": "c_custkey", "seg": "c_mktsegment", "ok": "o_orderkey", "op": "o_orderpriority"}, ["n", "sk"], J["w2"]))
def direct_access_w2(spark, sf_dir):
    """Three levels of descent; nations are keys that many tuples share."""
    inst = instance(spark, sf_dir, "w2")
    inst = JoinInstance({e: inst.relations[e] for e in ("SU", "CU", "OR")})
    da = build_direct(inst, ["n", "sk"])
    assert da.order == ["n", "sk", "ck", "seg", "ok", "op"], da.order
    return _ends(da, inst, ["n", "sk", "ck", "seg", "ok", "op"])


@q(" UNION ALL ".join(f"SELECT CAST({i} AS BIGINT) AS op_id, CAST(CASE WHEN count(*) > 0 THEN 100 ELSE 0 END AS BIGINT) AS k, CAST(0 AS BIGINT) AS invalid FROM {J['w1']} WHERE o_custkey = 7 AND o_orderpriority = '1-URGENT' AND c_mktsegment = '{s}'" for i, s in enumerate(("MACHINERY", "HOUSEHOLD"))))
def da_sample_case2_w1(spark, sf_dir):
    inst = instance(spark, sf_dir, "w1")
    req = _ask(spark, [(i, 7, "1-URGENT", s, 100) for i, s in enumerate(("MACHINERY", "HOUSEHOLD"))], "op_id long, ck long, op string, seg string, k long")
    s = materialize(sample_direct_parts(build_direct_parts(inst, ["ck", "op", "seg"]), req, 11).withColumn("is_nil", F.lit(False)), "direct-draws")
    asked = req.select("op_id", *(F.col(a).alias(f"q_{a}") for a in ("ck", "op", "seg")))
    good = valid(s.join(asked, "op_id"), inst, {a: f"q_{a}" for a in ("ck", "op", "seg")}).groupBy("op_id").agg(F.count(F.lit(1)).alias("_good"))
    got = req.select("op_id").join(s.groupBy("op_id").agg(F.count(F.lit(1)).alias("_k")), "op_id", "left").join(good, "op_id", "left")
    return got.select("op_id", F.coalesce("_k", F.lit(0)).cast("long").alias("k"), (F.coalesce("_k", F.lit(0)) - F.coalesce("_good", F.lit(0))).cast("long").alias("invalid"))


# unions ----------------------------------------------------------------------------------------------------------
_U = "SELECT DISTINCT l_suppkey AS s, l_partkey AS e FROM lineitem WHERE l_suppkey < 8"


def _union_query(mode: str):
    def run(spark, sf_dir):
        sets = materialize(supplier_parts(spark, sf_dir).filter("set_id < 8"), "sets")
        fam = ExplicitSets(sets)
        ops, quota = _ask(spark, [(0, i) for i in range(8)], "op_id long, set_id long"), _ask(spark, [(0, 400)], "op_id long, k long")
        s = materialize(fam.sample(ops, quota, 17, mode), "union")
        x = fam.exact(ops).first()
        t = fam.judged(ops, _ask(spark, [(0, 3000)], "op_id long, k long"), 18, 1, mode)
        r = t.agg(F.avg(F.col("accepted").cast("int")).alias("rate"), F.count(F.lit(1)).alias("n")).first()
        p = x["distinct"] / x["total"]
        near = abs(r["rate"] - p) < 5 * (p * (1 - p) / r["n"]) ** 0.5 + 1e-9
        bad = s.join(sets.select("elem").distinct(), "elem", "left_anti").count()
        return spark.createDataFrame([(x["m"], x["total"], x["distinct"], s.count(), bad, bool(near))], "m long, total long, distinct long, k long, outside long, rate_fits boolean".replace("distinct", "n_distinct"))

    return run


_USQL = f"SELECT CAST(8 AS BIGINT) AS m, CAST(count(*) AS BIGINT) AS total, CAST(count(DISTINCT e) AS BIGINT) AS n_distinct, CAST(400 AS BIGINT) AS k, CAST(0 AS BIGINT) AS outside, true AS rate_fits FROM ({_U})"
for _m, _k in (("degree", "union_baseline_w11"), ("lookup", "union_lookup_w11"), ("gamma", "union_gamma_w11"), ("gamma_arrow", "union_gamma_arrow_w11")):
    q(_USQL, _k)(_union_query(_m))


def _trials(spark, sf_dir, n: int, mode: str) -> tuple[DataFrame, ExplicitSets, DataFrame]:
    fam = ExplicitSets(materialize(supplier_parts(spark, sf_dir).filter("set_id < 8"), "sets"))
    ops = _ask(spark, [(0, i) for i in range(8)], "op_id long, set_id long")
    return materialize(accept(fam.trials(ops, _ask(spark, [(0, n)], "op_id long, k long"), 23, 1), 23, mode), "trials"), fam, ops


@q(f"SELECT DISTINCT CAST(d AS INTEGER) AS owners, true AS mean_fits, true AS in_range FROM (SELECT e, count(*) AS d FROM ({_U}) GROUP BY e)")
def gamma_mean_by_degree(spark, sf_dir):
    t, _, _ = _trials(spark, sf_dir, 20_000, "gamma")
    g = t.groupBy(F.size("owners").alias("owners")).agg(F.avg("gamma").alias("a"), F.stddev_samp("gamma").alias("s"), F.count(F.lit(1)).alias("n"), F.min("gamma").alias("lo"), F.max("gamma").alias("hi"))
    fits = F.abs(F.col("a") - 8 / F.col("owners")) <= 5 * F.coalesce("s", F.lit(8.0)) / F.sqrt("n") + 1e-9
    return g.select("owners", fits.alias("mean_fits"), ((F.col("lo") >= 1) & (F.col("hi") <= 8)).alias("in_range"))


_SWEEP = (2, 8, 32, 128)


@q(f"""WITH s AS (SELECT DISTINCT l_suppkey AS s, l_partkey AS e FROM lineitem), o AS (SELECT m, unnest(range(m)) AS s FROM (VALUES {", ".join(f"({m})" for m in _SWEEP)}) t(m)),
u AS (SELECT CAST(m AS VARCHAR) AS op, m, s.e FROM o JOIN s USING (s) UNION ALL SELECT 'equal', 16, e FROM s, range(16) WHERE s = 1 UNION ALL SELECT 'apart', 16, e FROM (SELECT DISTINCT e FROM s))
SELECT op, CAST(m AS BIGINT) AS m, CAST(count(*) AS BIGINT) AS total, CAST(count(DISTINCT e) AS BIGINT) AS n_distinct, CAST(100 AS BIGINT) AS k, true AS rate_fits, true AS lookups_fit FROM u GROUP BY ALL""")
def union_probe_sweep_w11(spark, sf_dir):
    """Lookups made for a sample, for growing numbers of sets, equal sets and disjoint sets: about 2 m at most, whatever N / n is."""
    sets = supplier_parts(spark, sf_dir)
    equal = sets.filter("set_id = 1").select(F.explode(F.sequence(F.lit(1_000_000).cast("long"), F.lit(1_000_015).cast("long"))).alias("set_id"), "elem")
    apart = sets.select((F.pmod("elem", F.lit(16)) + 2_000_000).alias("set_id"), "elem").distinct()
    fam = ExplicitSets(materialize(sets.unionByName(equal).unionByName(apart), "sets"))
    lists = {str(m): range(m) for m in _SWEEP} | {"equal": range(1_000_000, 1_000_016), "apart": range(2_000_000, 2_000_016)}
    ops = _ask(spark, [(i, s) for i, ids in enumerate(lists.values()) for s in ids], "op_id long, set_id long")
    x = fam.exact(ops).collect()
    t = materialize(fam.judged(ops, _ask(spark, [(i, 6000) for i in range(len(lists))], "op_id long, k long"), 19, 1), "judged")
    cost = {r["op_id"]: r for r in t.groupBy("op_id").agg(F.avg("probes").alias("probes"), F.avg(F.col("accepted").cast("int")).alias("rate"), F.count(F.lit(1)).alias("n")).collect()}
    k = {r["op_id"]: r["count"] for r in first_accepted(t, _ask(spark, [(i, 100) for i in range(len(lists))], "op_id long, k long")).groupBy("op_id").count().collect()}
    names, rows = list(lists), []
    for r in x:
        c, p = cost[r["op_id"]], r["distinct"] / r["total"]
        near = abs(c["rate"] - p) < 5 * (p * (1 - p) / c["n"]) ** 0.5 + 1e-9
        # rounds double, so that up to twice the sets asked one by one are looked up: 2 (m + N / n) a sample
        fits = c["probes"] / c["rate"] <= 1.15 * 2 * (r["m"] + r["total"] / r["distinct"])
        rows.append((names[r["op_id"]], r["m"], r["total"], r["distinct"], k[r["op_id"]], bool(near), bool(fits)))
    return spark.createDataFrame(rows, "op string, m long, total long, n_distinct long, k long, rate_fits boolean, lookups_fit boolean")


@q(f"SELECT how, CAST(n AS BIGINT) AS n_distinct, true AS inside FROM (SELECT count(DISTINCT e) AS n FROM ({_U})), (VALUES ('gamma'), ('degree'), ('rate')) t(how)")
def union_size_estimate(spark, sf_dir):
    out = []
    t, fam, ops = _trials(spark, sf_dir, 20_000, "gamma")
    x = fam.exact(ops).first()
    for how in ("gamma", "degree", "rate"):
        e = estimate_union_size(t, F.lit(x["total"]), how).first()
        out.append((how, x["distinct"], abs(e["estimate"] - x["distinct"]) <= 5 * e["std_error"]))
    return spark.createDataFrame(out, "how string, n_distinct long, inside boolean")


@q(f"SELECT CAST(count(DISTINCT e) AS BIGINT) AS n_distinct, true AS inside, true AS threshold_is_tighter FROM ({_U})")
def union_size_coverage_w11(spark, sf_dir):
    t, fam, ops = _trials(spark, sf_dir, 20_000, "gamma")
    x, t = fam.exact(ops).first(), materialize(coverage_steps(t, 23), "coverage")
    walk, threshold = (estimate_union_size(t, F.lit(x["total"]), how).first() for how in ("coverage", "gamma"))
    return spark.createDataFrame([(x["distinct"], abs(walk["estimate"] - x["distinct"]) <= 5 * walk["std_error"], threshold["std_error"] < walk["std_error"])], "n_distinct long, inside boolean, threshold_is_tighter boolean")


# disjunctions ----------------------------------------------------------------------------------------------------
_W1D = ["c_mktsegment = 'BUILDING'", "o_orderpriority = '1-URGENT'", "l_returnflag = 'R'"]
_W1F = ["o_orderpriority = '1-URGENT'", "o_orderpriority = '2-HIGH'"]
_W4D = ["user_id = 8", "(user_id = 8 AND event_type = 'click')", "event_type = 'error'"]
#: name -> instance, conditions as a predicate, as SQL, SQL join
DNFS = {
    "w1d": ("w1", Dnf.from_predicate("seg = 'BUILDING' OR op = '1-URGENT' OR rf = 'R'"), _W1D, J["w1"]),
    "w1f": ("w1f", Dnf.from_predicate("op IN ('1-URGENT', '2-HIGH')"), _W1F, "lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "w4d": ("w4", Dnf.from_predicate("u = 8 OR u = 8 AND et = 'click' OR et = 'error'"), _W4D, J["w4"]),
}


def _dnf_sizes(name: str) -> None:
    inst_name, dnf, conds, join = DNFS[name]

    def run(spark, sf_dir):
        inst = instance(spark, sf_dir, inst_name)
        s = DnfSampler(inst, [dnf])
        n = inst.full_join().filter(dnf.column()).count()
        return s.sizes(spark).select("disjunct_id", F.col("size").cast("long"), F.lit(n).cast("long").alias("union_size"))

    sql = " UNION ALL ".join(f"SELECT CAST({i} AS INTEGER) AS disjunct_id, CAST(count(*) FILTER (WHERE {c}) AS BIGINT) AS size, CAST(count(*) FILTER (WHERE {' OR '.join(conds)}) AS BIGINT) AS union_size FROM {join}" for i, c in enumerate(conds))
    q(sql, f"dnf_sizes_{name}")(run)


def _dnf_sample(name: str, k: int = 300) -> None:
    inst_name, dnf, conds, join = DNFS[name]

    def run(spark, sf_dir):
        inst = instance(spark, sf_dir, inst_name)
        d = DnfSampler(inst, [dnf], build_many(inst, dnf.patterns, keep=keeper(name)))
        s = materialize(d.sample(spark, k, 29), "dnf")
        total = d.sizes(spark).agg(F.sum("size")).first()[0]
        bad = s.count() - valid(s, inst).filter(dnf.column()).count()
        own = degree_by_pattern(s, d.requests(spark)).filter("owners_n < 1").count()
        return spark.createDataFrame([(int(total), s.count(), bad, own)], "total long, k long, invalid long, unowned long")

    sizes = " + ".join(f"count(*) FILTER (WHERE {c})" for c in conds)
    q(f"SELECT CAST({sizes} AS BIGINT) AS total, CAST({k} AS BIGINT) AS k, CAST(0 AS BIGINT) AS invalid, CAST(0 AS BIGINT) AS unowned FROM {join}", f"sample_dnf_{name}")(run)


for _n in DNFS:
    _dnf_sizes(_n)
    _dnf_sample(_n)


@q(f"SELECT CAST(count(*) AS BIGINT) AS union_size, true AS inside FROM {J['w4']} WHERE {' OR '.join(_W4D)}")
def dnf_size_estimate_w4d(spark, sf_dir):
    inst = instance(spark, sf_dir, "w4")
    d = DnfSampler(inst, [DNFS["w4d"][1]], build_many(inst, DNFS["w4d"][1].patterns, keep=keeper("est-w4d")))
    n = inst.full_join().filter(DNFS["w4d"][1].column()).count()
    e = d.estimate(spark, 4000, 31).first()
    return spark.createDataFrame([(n, abs(e["estimate"] - n) <= e["bound"])], "union_size long, inside boolean")


# enumeration -----------------------------------------------------------------------------------------------------
_W4COLS = "user_id AS u, event_id AS eid, event_type AS et, o_orderkey AS ok, o_orderpriority AS op"


@q(f"SELECT {_W4COLS} FROM {J['w4']} WHERE user_id = 8")
def report_w4_user(spark, sf_dir):
    ix = build_index(instance(spark, sf_dir, "w4"), ["u"])
    return report(ix, _ask(spark, [(0, 8)], "op_id long, u long")).select("u", "eid", "et", "ok", "op")


@q(f"SELECT {_W4COLS} FROM {J['w4']} WHERE {' OR '.join(_W4D)}")
def report_dnf_w4d(spark, sf_dir):
    return report_dnf(DnfSampler(instance(spark, sf_dir, "w4"), [DNFS["w4d"][1]]), spark).select("u", "eid", "et", "ok", "op")


def _permutation_facts(df: DataFrame, attrs: list[str]) -> DataFrame:
    n = F.count(F.lit(1))
    return df.agg(n.alias("n"), F.countDistinct(*attrs).alias("different"), F.coalesce(F.min("ord"), F.lit(-1)).alias("first"), F.coalesce(F.max("ord"), F.lit(-1)).alias("last"), F.countDistinct("ord").alias("places"), F.sum((F.col("phase") == 1).cast("long")).alias("phase1"))


def _perm_sql(join: str, cond: str) -> str:
    return f"SELECT CAST(count(*) AS BIGINT) AS n, CAST(count(*) AS BIGINT) AS different, CAST(CASE WHEN count(*) = 0 THEN -1 ELSE 0 END AS BIGINT) AS first, CAST(count(*) - 1 AS BIGINT) AS last, CAST(count(*) AS BIGINT) AS places, CAST(count(*) // 2 AS BIGINT) AS phase1 FROM {join} WHERE {cond}"


@q(_perm_sql(J["w4"], "user_id = 8"))
def enumerate_w4_user(spark, sf_dir):
    ix = build_index(instance(spark, sf_dir, "w4"), ["u"], keep=keeper("enum-w4"))
    return _permutation_facts(enumerate_conj(ix, _ask(spark, [(0, 8)], "op_id long, u long"), 13), ix.attrs)


_W4S = "(user_id = 8 OR user_id = 3 AND event_type = 'click' OR user_id = 8 AND event_type = 'error')"


@q(_perm_sql(J["w4"], _W4S))
def enumerate_dnf_w4(spark, sf_dir):
    dnf = Dnf.from_predicate("u = 8 OR u = 3 AND et = 'click' OR u = 8 AND et = 'error'")
    inst = instance(spark, sf_dir, "w4")
    d = DnfSampler(inst, [dnf], build_many(inst, dnf.patterns, keep=keeper("enum")))
    return _permutation_facts(enumerate_dnf(d, spark, 13), sorted(inst.graph.attrs))


@q(f"SELECT CAST(count(*) AS BIGINT) AS size, CAST(120 AS BIGINT) AS k, CAST(0 AS BIGINT) AS invalid FROM {J['w4']} WHERE user_id = 8")
def pad_dnf_w4(spark, sf_dir):
    """A conjunction among disjuncts of absent values: the same sizes and the same results."""
    dnf = pad_dnf({"u": 8}, [{"u": -1}, {"et": "no such type"}, {"op": "none"}])
    inst = instance(spark, sf_dir, "w4")
    d = DnfSampler(inst, [dnf], build_many(inst, dnf.patterns, keep=keeper("pad")))
    s = materialize(d.sample(spark, 120, 3), "padded")
    bad = s.count() - valid(s, inst).filter("u = 8").count()
    return d.sizes(spark).agg(F.sum("size").cast("long").alias("size")).select("size", F.lit(s.count()).cast("long").alias("k"), F.lit(bad).cast("long").alias("invalid"))


@q(_perm_sql(J["w1"], "o_custkey = 7 AND o_orderpriority = '1-URGENT' AND c_mktsegment = 'MACHINERY'").replace("CAST(count(*) // 2 AS BIGINT) AS phase1", "CASE WHEN count(*) = 0 THEN NULL ELSE CAST(count(*) // 2 AS BIGINT) END AS phase1"))
def enumerate_case2_w1(spark, sf_dir):
    ix = build_index(instance(spark, sf_dir, "w1"), ["seg", "ck", "op"], keep=keeper("enum-w1"))
    return _permutation_facts(enumerate_conj(ix, _ask(spark, [(0, "MACHINERY", 7, "1-URGENT")], "op_id long, seg string, ck long, op string"), 13), ix.attrs)


_PACES = [(1, 1), (3, 1), (5, 2)]


@q(f"SELECT size, lam_rep, lam_sam, alpha, half, half // alpha AS released, half - half // alpha AS queued FROM (SELECT size, CAST(b AS BIGINT) AS lam_rep, CAST(c AS BIGINT) AS lam_sam, CAST(ceil(1 + b / c) AS BIGINT) AS alpha, size // 2 AS half FROM (SELECT DISTINCT CAST(count(*) AS BIGINT) AS size FROM {J['w4']} GROUP BY user_id), (VALUES {_case(_PACES)}) t(b, c))")
def enumeration_schedule(spark, sf_dir):
    """For every size that the selection of a user has."""
    sizes = all_sizes(build_index(instance(spark, sf_dir, "w4"), ["u"])).select(F.col("total").cast("long").alias("size")).distinct()
    return schedule_table(sizes, _PACES)


# hardness, baselines -----------------------------------------------------------------------------------------------
_PAIRS = [(1, 2), (3, 4), (5, 6), (7, 8)]


@q(f"SELECT a, b, NOT EXISTS (SELECT 1 FROM lineitem x JOIN lineitem y ON x.l_partkey = y.l_partkey WHERE x.l_suppkey = a AND y.l_suppkey = b) AS disjoint FROM (SELECT CAST(p AS BIGINT) AS a, CAST(r AS BIGINT) AS b FROM (VALUES {_case(_PAIRS)}) t(p, r))")
def disjoint_pairs(spark, sf_dir):
    """Whether the parts of two suppliers meet, each pair by one sample of the reduction over all suppliers."""
    inst = disjointness_instance(supplier_parts(spark, sf_dir), SchemaGraph.of({"AX": "AX", "XB": "XB"}), "AB", ["A", "X", "B"])
    return spark.createDataFrame([(a, b, disjoint(inst, "AB", ["A", "X", "B"], a, b)) for a, b in _PAIRS], "a long, b long, disjoint boolean")


def _baseline_facts(spark, inst: JoinInstance, s: DataFrame, cond: dict, k: int) -> DataFrame:
    s = materialize(s, "baseline")
    good = valid(s.withColumn("is_nil", F.lit(False)), inst)
    for a, v in cond.items():
        good = good.filter(F.col(a) == F.lit(v))
    n = int(join_size(inst.select(cond)).first()[0])
    return spark.createDataFrame([(n, s.count(), s.count() - good.count())], "size long, k long, invalid long")


_BSQL = "SELECT CAST(count(*) AS BIGINT) AS size, CAST(100 AS BIGINT) AS k, CAST(0 AS BIGINT) AS invalid FROM {j} WHERE {c}"


@q(_BSQL.format(j=J["w4"], c="user_id = 8"))
def baseline_materialize(spark, sf_dir):
    inst = instance(spark, sf_dir, "w4")
    return _baseline_facts(spark, inst, B.baseline_materialize(inst, {"u": 8}, 100, 3), {"u": 8}, 100)


@q(_BSQL.format(j=J["w4"], c="event_type = 'click' AND o_orderpriority = '1-URGENT'"))
def baseline_rebuild(spark, sf_dir):
    inst, cond = instance(spark, sf_dir, "w4"), {"et": "click", "op": "1-URGENT"}
    return _baseline_facts(spark, inst, B.baseline_rebuild(inst, cond, 100, 3).filter("not is_nil"), cond, 100)


@q(_BSQL.format(j=J["w1"], c="c_mktsegment = 'BUILDING' AND o_orderpriority = '1-URGENT'"))
def baseline_reject(spark, sf_dir):
    inst, cond = instance(spark, sf_dir, "w1"), {"seg": "BUILDING", "op": "1-URGENT"}
    return _baseline_facts(spark, inst, B.sample_infeasible(inst, cond, 100, 3), cond, 100)


@q(f"SELECT CAST(count(*) AS BIGINT) AS n, CAST(count(*) AS BIGINT) AS places, CAST(count(*) - 1 AS BIGINT) AS last FROM {J['w4']} WHERE user_id = 8")
def baseline_shuffle(spark, sf_dir):
    ix = build_index(instance(spark, sf_dir, "w4"), ["u"])
    s = B.baseline_shuffle(report(ix, _ask(spark, [(0, 8)], "op_id long, u long")), 5)
    return s.agg(F.count(F.lit(1)).alias("n"), F.countDistinct("ord").alias("places"), F.max("ord").alias("last"))


@q(f"SELECT CAST(count(*) AS BIGINT) AS join_size, CAST(0 AS BIGINT) AS invalid, true AS smaller FROM {J['w4']}")
def baseline_tablesample(spark, sf_dir):
    inst = instance(spark, sf_dir, "w4")
    s = materialize(B.baseline_tablesample(inst, 0.3, 3), "tablesample")
    n = int(join_size(inst).first()[0])
    bad = s.count() - valid(s.withColumn("is_nil", F.lit(False)), inst).count()
    return spark.createDataFrame([(n, bad, s.count() < n)], "join_size long, invalid long, smaller boolean")


@q(f"SELECT CAST(count(*) AS BIGINT) AS size, CAST(30 AS BIGINT) AS k, CAST(0 AS BIGINT) AS invalid FROM {J['w1']} WHERE c_mktsegment = 'BUILDING' AND o_orderpriority = '1-URGENT'")
def infeasible_w1(spark, sf_dir):
    """A pattern that no index serves: rejection on its largest feasible part."""
    inst, cond = instance(spark, sf_dir, "w1"), {"seg": "BUILDING", "op": "1-URGENT"}
    s = materialize(B.sample_infeasible(inst, cond, 30, 3).withColumn("is_nil", F.lit(False)), "infeasible")
    bad = s.count() - valid(s, inst).filter("seg = 'BUILDING' and op = '1-URGENT'").count()
    return join_size(inst.select(cond)).select(F.col("join_size").cast("long").alias("size"), F.lit(s.count()).cast("long").alias("k"), F.lit(bad).cast("long").alias("invalid"))


# aggregates from samples ---------------------------------------------------------------------------------------------
@q(f"SELECT CAST(count(*) AS BIGINT) AS total, true AS avg_inside, true AS sum_inside FROM {J['w1']} WHERE c_mktsegment = 'BUILDING'")
def approx_agg_w1(spark, sf_dir):
    inst = instance(spark, sf_dir, "w1")
    ix = build_index(inst, ["seg"], keep=keeper("agg-w1"))
    req = _ask(spark, [(0, "BUILDING", 4000)], "op_id long, seg string, k long")
    li = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("ok"), F.col("l_partkey").alias("pk"), F.col("l_suppkey").alias("sk"), "l_extendedprice")
    s = attach_payload(sample_conj(ix, req, 19), li, ["ok", "pk", "sk"])
    got = approx_aggregates(s, conj_size(ix, req), F.col("l_extendedprice")).first()
    true_avg, true_sum = inst.select({"seg": "BUILDING"}).full_join().join(li, ["ok", "pk", "sk"]).agg(F.avg("l_extendedprice"), F.sum("l_extendedprice")).first()
    return spark.createDataFrame([(int(got["total"]), abs(got["avg"] - true_avg) <= 1.3 * got["avg_error"], abs(got["sum"] - true_sum) <= 1.3 * got["sum_error"])], "total long, avg_inside boolean, sum_inside boolean")


@q(f"SELECT CAST(count(*) AS BIGINT) AS union_size, true AS size_inside, true AS avg_inside, true AS sum_inside FROM {J['w4']} WHERE {' OR '.join(_W4D)}")
def approx_agg_dnf(spark, sf_dir):
    """Mean and sum over a disjunction: its size is estimated from trials, the mean comes from other draws."""
    dnf, inst = DNFS["w4d"][1], instance(spark, sf_dir, "w4")
    d = DnfSampler(inst, [dnf], build_many(inst, dnf.patterns, keep=keeper("agg")))
    value = load(spark, sf_dir, "events").select(F.col("event_id").alias("eid"), "value")
    s = attach_payload(materialize(d.sample(spark, 2000, 5), "agg"), value, ["eid"])
    size = d.estimate(spark, 4000, 6).select("op_id", F.col("estimate").alias("total"), "bound")
    e = size.first()
    got = approx_aggregates(s, size, F.col("value")).first()
    n, avg, total = inst.full_join().filter(dnf.column()).join(value, "eid").agg(F.count(F.lit(1)), F.avg("value"), F.sum("value")).first()
    slack = 1.3 * got["sum_error"] + e["bound"] * abs(got["avg"])
    return spark.createDataFrame([(n, abs(e["total"] - n) <= e["bound"], abs(got["avg"] - avg) <= 1.3 * got["avg_error"], abs(got["sum"] - total) <= slack)], "union_size long, size_inside boolean, avg_inside boolean, sum_inside boolean")


@q(f"SELECT CAST(count(*) AS BIGINT) AS total, true AS inside FROM {J['w1']}")
def selectivity_w1(spark, sf_dir):
    inst = instance(spark, sf_dir, "w1")
    ix = build_index(inst, keep=keeper("sel-w1"))
    n = int(join_size(inst).first()[0])
    got = selectivity(sample_conj(ix, _ask(spark, [(0, 4000)], "op_id long, k long"), 7), F.col("seg") == "BUILDING").first()
    share = int(join_size(inst.select({"seg": "BUILDING"})).first()[0]) / n
    return spark.createDataFrame([(n, abs(got["share"] - share) <= 1.3 * got["error"])], "total long, inside boolean")


@q(f"SELECT c_mktsegment AS seg, CAST(20 AS BIGINT) AS k, CAST(count(*) AS BIGINT) AS total FROM {J['w1']} GROUP BY 1")
def stratified_seg(spark, sf_dir):
    ix = build_index(instance(spark, sf_dir, "w1"), ["seg"], keep=keeper("strat-w1"))
    req = all_sizes(ix).select(F.xxhash64("seg").alias("op_id"), "seg", F.lit(20).cast("long").alias("k"), "total")
    s = sample_conj(ix, req.drop("total"), 3)
    return s.groupBy("seg").agg(F.count(F.lit(1)).alias("k")).join(req.select("seg", F.col("total").cast("long")), "seg")


@q("SELECT 'seg' AS z, CAST(count(*) AS BIGINT) AS total FROM " + J["w1"] + " WHERE c_mktsegment = 'BUILDING'")
def index_save_load(spark, sf_dir):
    from ..functions.scratch import new_path

    inst = instance(spark, sf_dir, "w1")
    path = new_path(spark, "index")
    save_index(build_index(inst, ["seg"]), path)
    ix = load_index(spark, path, inst)
    return conj_size(ix, _ask(spark, [(0, "BUILDING")], "op_id long, seg string")).select(F.lit("seg").alias("z"), F.col("total").cast("long"))


@q("SELECT l_returnflag AS rf, l_linestatus AS ls, CAST(count(*) AS BIGINT) AS total FROM " + J["w1"] + " GROUP BY 1, 2")
def index_refresh_w1(spark, sf_dir):
    """Sizes after returned line items were appended to an index over all others."""
    whole = instance(spark, sf_dir, "w1")
    late = F.coalesce(F.col("rf") != "N", F.lit(False))
    items = whole.relations["LI"]
    live = LiveIndex(JoinInstance({**whole.relations, "LI": items.where(~late)}), ["rf", "ls"], keeper("refresh"))
    live.append({"LI": items.df.filter(late)}, fresh=True)
    return all_sizes(live.index).select("rf", "ls", F.col("total").cast("long"))


@q(f"SELECT CAST(count(*) AS BIGINT) AS n, CAST(if(count(*) > 0, 300, 0) AS BIGINT) AS draws, CAST(if(count(*) > 0, 300, 0) AS BIGINT) AS fitting FROM {J['w4']} WHERE event_type = 'click'")
def datasource_sample(spark, sf_dir):
    """Samples through the data source: the equality of the reader's filter reaches the index."""
    from ..functions.scratch import new_path
    from ..sources.joinsample import register, samples

    inst, path = instance(spark, sf_dir, "w4"), new_path(spark, "index-source")
    index = build_index(inst, ["et"])
    save_index(index, path)
    register(spark)
    drawn = materialize(samples(spark, path, {"et": "click"}, 300, 3), "source-draws")
    n = int(conj_size(load_index(spark, path, inst), _ask(spark, [(0, "click")], "op_id long, et string")).first()["total"])
    return spark.createDataFrame([(n, drawn.count(), valid(drawn.withColumn("is_nil", F.lit(False)), inst).count())], "n long, draws long, fitting long")


@q(f"SELECT CAST(3 AS BIGINT) AS trees, true AS all_valid, CAST(count(*) AS BIGINT) AS join_size FROM {J['w4']} JOIN customer ON user_id = c_custkey")
def join_trees_example1(spark, sf_dir):
    """All join trees of three relations that share an attribute, as in the worked example; any of them carries the plan."""
    customer = Relation.of(load(spark, sf_dir, "customer"), {"c_custkey": "u", "c_nationkey": "n"}, key=True)
    relations = {**instance(spark, sf_dir, "w4").relations, "CU": customer}
    trees, sizes = all_join_trees(JoinInstance(relations).graph), []
    for t in trees:
        inst = JoinInstance(relations)
        inst.tree = t
        sizes.append(join_size(inst).select(F.col("join_size").cast("long")))
    n = F.max("join_size")
    return _union(sizes).agg(F.count(F.lit(1)).alias("trees"), (F.lit(all(t.verify() for t in trees)) & (F.min("join_size") == n)).alias("all_valid"), n.alias("join_size"))


@q("""WITH o AS (SELECT o_orderkey, o_custkey FROM orders WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_orderkey = o_orderkey))
SELECT CAST((SELECT count(*) FROM lineitem) + (SELECT count(*) FROM orders) + (SELECT count(*) FROM customer) AS BIGINT) AS size_in,
  CAST((SELECT count(*) FROM lineitem) + (SELECT count(*) FROM o) + (SELECT count(DISTINCT o_custkey) FROM o) AS BIGINT) AS alias_rows""")
def measure_space_w1(spark, sf_dir):
    """Rows of the alias tables: one for every live tuple of each relation, so that space is linear in the input."""
    inst = instance(spark, sf_dir, "w1")
    ix = build_index(inst, ["seg"])
    rows = sum(a.filter("_no >= 0").count() for c in ix.parts for a in c.alias.values())
    return spark.createDataFrame([(inst.size_in, rows)], "size_in long, alias_rows long")


@q(f"SELECT CAST(count(*) AS BIGINT) AS n, true AS draws_fit, true AS in_order FROM {J['w4']} WHERE user_id = 8")
def enumeration_delay_w4(spark, sf_dir):
    """The paced iterator on its model clock: draws for the first half against their expectation, results in order of time."""
    ix = build_index(instance(spark, sf_dir, "w4"), ["u"], keep=keeper("delay-w4"))
    got = list(RandomEnumerator(ix, _ask(spark, [(0, 8)], "op_id long, u long"), 13, lam_rep=3).timed())
    n, clocks = len(got), [c for c, _ in got]
    half, alpha = n // 2, 4
    if half < alpha:
        return spark.createDataFrame([(n, True, clocks == sorted(clocks))], "n long, draws_fit boolean, in_order boolean")
    seen = half // alpha * alpha  # the last result of phase 1 leaves when so many have been drawn
    mean, var = sum(n / (n - i) for i in range(seen)), sum(n * i / (n - i) ** 2 for i in range(seen))
    return spark.createDataFrame([(len({tuple(r) for _, r in got}), abs(clocks[seen // alpha - 1] - mean) <= 6 * var**0.5 + 1, clocks == sorted(clocks))], "n long, draws_fit boolean, in_order boolean")


_TWO = "(user_id = 8 AND event_type = 'click' OR user_id = 8 AND o_orderpriority = '1-URGENT')"


@q(f"SELECT CAST(count(*) AS BIGINT) AS cells, CAST(20 * count(*) AS BIGINT) AS draws, true AS uniform, CAST(0 AS BIGINT) AS outside FROM {J['w4']} WHERE {_TWO}")
def sample_dnf_uniform_w4(spark, sf_dir):
    """Draws of a disjunction whose members overlap, against equal shares of its results."""
    inst, dnf = instance(spark, sf_dir, "w4"), Dnf.from_predicate("u = 8 AND et = 'click' OR u = 8 AND op = '1-URGENT'")
    d = DnfSampler(inst, [dnf], build_many(inst, dnf.patterns, keep=keeper("uniform")))
    everything = materialize(report_dnf(d, spark).drop("op_id"), "all-results")
    cells = everything.count()
    if not cells:
        return spark.createDataFrame([(0, 0, True, 0)], "cells long, draws long, uniform boolean, outside long")
    s = materialize(d.sample(spark, 20 * cells, 37), "uniform-draws")
    counts = materialize(s.groupBy(*everything.columns).count(), "counts")
    outside = counts.join(everything, everything.columns, "left_anti").count()
    return spark.createDataFrame([(cells, s.count(), chi_square_uniform(counts, cells) < chi_square_limit(cells - 1), outside)], "cells long, draws long, uniform boolean, outside long")


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Samples of order chains under two conditions that arrive with the requests; one has components, one no result."""
    inst = instance(spark, sf_dir, "w1")
    ix = build_index(inst, ["seg", "ck", "op"])
    req = _ask(spark, [(0, "HOUSEHOLD", 7, "1-URGENT", 20), (1, "MACHINERY", 7, "1-URGENT", 20)], "op_id long, seg string, ck long, op string, k long")
    return sample_conj(ix, req, 42)


__all__ = ["BIG", "flagship", "q"]
