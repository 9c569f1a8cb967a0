"""The experiment workloads on the given tables: relations in a common name space for natural joins."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .relation import JoinInstance, Relation
from .sources.tables import load

#: Attribute <- column of every relation; the flag says that the columns contain a key.
_LI1 = ("lineitem", {"l_orderkey": "ok", "l_partkey": "pk", "l_suppkey": "sk", "l_returnflag": "rf", "l_linestatus": "ls"}, True)
W1 = {"LI": _LI1, "OR": ("orders", {"o_orderkey": "ok", "o_custkey": "ck", "o_orderpriority": "op", "o_orderstatus": "os"}, True), "CU": ("customer", {"c_custkey": "ck", "c_nationkey": "cn", "c_mktsegment": "seg"}, True)}
W1F = {"LI": _LI1, "OR": W1["OR"]}
W2 = {"SU": ("supplier", {"s_suppkey": "sk", "s_nationkey": "n"}, True), "CU": ("customer", {"c_custkey": "ck", "c_nationkey": "n", "c_mktsegment": "seg"}, True), "OR": ("orders", {"o_orderkey": "ok", "o_custkey": "ck", "o_orderpriority": "op"}, True)}
W3 = {"L1": ("lineitem", {"l_orderkey": "ok1", "l_partkey": "pk"}, False), "L2": ("lineitem", {"l_orderkey": "ok2", "l_partkey": "pk"}, False)}
W4 = {"EV": ("events", {"event_id": "eid", "user_id": "u", "event_type": "et"}, True), "OR": ("orders", {"o_orderkey": "ok", "o_custkey": "u", "o_orderpriority": "op"}, True)}
W5 = {"DO": ("documents", {"doc_id": "d", "lang": "lang", "source": "src"}, True), "LB": ("labels", {"doc_id": "d", "quality": "ql", "toxic": "tx"}, True)}
W6 = {"D1": ("documents", {"doc_id": "d1", "source": "src", "lang": "lang1"}, True), "D2": ("documents", {"doc_id": "d2", "source": "src", "lang": "lang2"}, True)}
W7 = {"T1": ("conversations", {"conv_id": "c", "turn": "t1", "role": "r1"}, True), "T2": ("conversations", {"conv_id": "c", "turn": "t2", "role": "r2"}, True)}
W8 = {"V1": ("embeddings", {"vec_id": "v1", "label": "lb"}, True), "V2": ("embeddings", {"vec_id": "v2", "label": "lb"}, True)}
W9 = {"LI": ("lineitem", {"l_orderkey": "ok", "l_suppkey": "sk", "l_partkey": "pk"}, True), "OR": ("orders", {"o_orderkey": "ok", "o_custkey": "ck"}, True), "CU": ("customer", {"c_custkey": "ck", "c_nationkey": "n"}, True), "SU": ("supplier", {"s_suppkey": "sk", "s_nationkey": "n"}, True)}
W10 = {
    "LI": ("lineitem", {"l_orderkey": "ok", "l_partkey": "pk", "l_suppkey": "sk", "l_returnflag": "rf"}, True), "OR": ("orders", {"o_orderkey": "ok", "o_custkey": "ck", "o_orderpriority": "op"}, True),
    "CU": W1["CU"], "PA": ("part", {"p_partkey": "pk", "p_brand": "br", "p_type": "ty", "p_size": "sz"}, True), "SU": ("supplier", {"s_suppkey": "sk", "s_nationkey": "sn"}, True),
    "NA": ("nation", {"n_nationkey": "cn", "n_regionkey": "cr"}, True), "RE": ("region", {"r_regionkey": "cr", "r_name": "crn"}, True),
}
ALL = {"w1": W1, "w1f": W1F, "w2": W2, "w3": W3, "w4": W4, "w5": W5, "w6": W6, "w7": W7, "w8": W8, "w9": W9, "w10": W10}

#: Condition patterns of the workloads and whether they can be served.
PATTERNS = {
    "w1": [(), ("seg",), ("rf", "ls"), ("ck", "op"), ("seg", "ck", "op"), ("ok", "rf", "op"), ("seg", "ck", "ok", "rf"), ("seg", "op"), ("seg", "rf"), ("ok", "seg")],
    "w2": [("n",), ("n", "ck", "op"), ("sk", "n", "ck", "op"), ("n", "seg", "op"), ("sk", "op")],
    "w3": [("pk",), ("ok1",), ("ok1", "pk", "ok2"), ("ok1", "ok2")],
    "w4": [("u",), ("et",), ("u", "et", "op"), ("et", "op")],
    "w5": [("d", "lang", "ql"), ("lang", "ql")],
    "w6": [("src", "lang1", "lang2"), ("lang1", "lang2")],
    "w7": [("c", "r1", "r2"), ("r1", "r2")],
    "w8": [("lb",), ("v1", "v2")],
    "w10": [("br", "ty"), ("cn", "cr"), ("crn",), ("pk", "ok", "ck", "br", "seg"), ("ok", "pk", "sk", "sn", "br", "op", "ck", "seg"), ("br", "seg"), ("crn", "seg")],
}
#: The example hypergraph of five relations over A to J.
EXAMPLE = {"EGH": "EGH", "CDE": "CDE", "GI": "GI", "ABC": "ABC", "EFJ": "EFJ"}


def instance(spark: SparkSession, sf_dir: str, name: str, semantics: str = "set") -> JoinInstance:
    return JoinInstance({e: Relation.of(load(spark, sf_dir, t), cols, semantics, key) for e, (t, cols, key) in ALL[name].items()})


def example_instance(spark: SparkSession, sf_dir: str, domain: int = 3) -> JoinInstance:
    """The example hypergraph on small domains derived from line items and orders."""
    li, od = load(spark, sf_dir, "lineitem"), load(spark, sf_dir, "orders")
    mod = lambda c, k: F.pmod(F.xxhash64(F.col(c), F.lit(k)), F.lit(domain)).cast("int")
    rel = lambda df, cols, names: Relation(df.filter(F.col(cols[0]) % 977 < 9).select(*(mod(c, i + 7 * len(names)).alias(n) for i, (c, n) in enumerate(zip(cols, names, strict=True)))).distinct(), tuple(names))
    return JoinInstance({
        "ABC": rel(li, ["l_orderkey", "l_partkey", "l_suppkey"], "ABC"), "CDE": rel(li, ["l_suppkey", "l_orderkey", "l_partkey"], "CDE"),
        "EGH": rel(od, ["o_orderkey", "o_custkey", "o_orderpriority"], "EGH"), "GI": rel(od, ["o_custkey", "o_orderkey"], "GI"), "EFJ": rel(od, ["o_orderkey", "o_orderstatus", "o_custkey"], "EFJ"),
    })


def supplier_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The set family (set_id, elem): the parts of every supplier."""
    return load(spark, sf_dir, "lineitem").select(F.col("l_suppkey").alias("set_id"), F.col("l_partkey").alias("elem")).distinct()
