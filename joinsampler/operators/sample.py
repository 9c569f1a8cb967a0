"""Uniform, independent samples of a selected join: one equi-join for each relation."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.planner import plan_component
from ..relation import JoinInstance
from .alias import draw_alias
from .index import PatternIndex, build_index, conj_size
from .primitives import BROADCAST_ROWS, explode_draws, rank_by_number, side


def requests_of(spark: SparkSession, conditions: list[Mapping[str, object]], k: int, like: PatternIndex) -> DataFrame:
    """(op_id, z..., k) for literal conditions; values take the types of the index."""
    types = {f.name: f.dataType.simpleString() for c in like.parts for f in c.sizes.schema if f.name in like.z}
    rows = [(i, *(c[a] for a in like.z), k) for i, c in enumerate(conditions)]
    schema = ", ".join(["op_id long", *(f"{a} {types[a]}" for a in like.z), "k long"])
    return spark.createDataFrame(rows, schema)


def draw_component(probes: DataFrame, index: PatternIndex, i: int, seed: int, where: list[str], backend: str = "xxhash64") -> DataFrame:
    """Probes (with z columns) and the attributes of component ``i``: root tuple by weight, then each child by its own."""
    c = index.parts[i]
    comp = c.plan
    own = [F.col(x) for x in where]
    key = {a: f"_z_{a}" for a in comp.z}
    p = probes.withColumns({f"_z_{a}": F.col(a) for a in comp.z}) if comp.z else probes
    p = draw_alias(p, c.alias[comp.root], c.sizes, key, seed, [*own, i, comp.root], "_t", c.several[comp.root], backend, c.large[comp.root])
    for n in comp.preorder:
        if n.parent is not None:
            link = {a: f"_v{i}_{a}" for a in n.shared}
            p = draw_alias(p, c.alias[n.edge], c.groups[n.edge], link, seed, [*own, i, n.edge], "_t", c.several[n.edge], backend, c.large[n.edge])
        new = [a for a in n.attrs if f"_v{i}_{a}" not in p.columns]
        p = p.withColumns({f"_v{i}_{a}": F.col("_t")[a] for a in new}).drop("_t") if new else p.drop("_t")
    return p.drop(*(f"_z_{a}" for a in comp.z))


def sample_conj(index: PatternIndex, requests: DataFrame, seed: int, backend: str = "xxhash64", nil_rows: bool = True) -> DataFrame:
    """op_id, draw, is_nil, attributes: ``k`` independent uniform results for each request (op_id, z..., k).

    A selection without results, a missing or a null constant gives ``k`` rows with is_nil and null attributes.
    Case 2 draws each component alone and puts them side by side: what they share has given values. The same
    seed and op_id give the same samples; different op_ids are independent.
    """
    sizes = conj_size(index, requests)
    asked = requests.join(sizes, "op_id")
    p = explode_draws(asked.filter("total > 0").drop("total"))
    for i in range(len(index.parts)):
        p = draw_component(p, index, i, seed, ["op_id", "draw"], backend)
    out = p.select("op_id", "draw", F.lit(False).alias("is_nil"), *_glued(index, p))
    if not nil_rows:
        return out
    nil = explode_draws(asked.filter("total = 0").drop("total")).select("op_id", "draw", F.lit(True).alias("is_nil"), *(F.lit(None).cast(out.schema[a].dataType).alias(a) for a in index.attrs))
    return out.unionByName(nil)


def _glued(index: PatternIndex, p: DataFrame):
    for a in index.attrs:
        i = next(i for i, c in enumerate(index.parts) if any(a in n.attrs for n in c.plan.preorder))
        yield F.col(f"_v{i}_{a}").alias(a)


def sample_join(inst: JoinInstance, k: int, seed: int, index: PatternIndex | None = None) -> DataFrame:
    """``k`` uniform results of the whole join: op_id (0), draw, is_nil, attributes."""
    index = index or build_index(inst)
    spark = index.parts[0].sizes.sparkSession
    return sample_conj(index, spark.createDataFrame([(0, k)], "op_id long, k long"), seed)


def sample_distinct(index: PatternIndex, request: DataFrame, k: int, seed: int, rounds: int = 20) -> DataFrame:
    """``k`` distinct results (all, if fewer) for one request (op_id, z...): the first occurrences of a stream of draws."""
    total = int(conj_size(index, request).first()["total"])
    want = min(k, total)
    draws = 2 * want + 16
    for _ in range(rounds):
        s = sample_conj(index, request.withColumn("k", F.lit(draws).cast("long")), seed, nil_rows=False)
        first = s.groupBy("op_id", *index.attrs).agg(F.min("draw").alias("draw"))
        if first.count() >= want:
            return rank_by_number(first, "draw", [], 100_000, "_rank").filter(F.col("_rank") < want).select("op_id", "draw", *index.attrs)
        draws *= 4
    raise RuntimeError("too many rounds")


def valid(samples: DataFrame, inst: JoinInstance, z: Mapping[str, str] | None = None) -> DataFrame:
    """The samples that are results: present in every relation."""
    out = samples.filter("not is_nil")
    for n in plan_component(inst.tree, list(inst.relations), (), next(iter(inst.relations))).preorder:
        out = out.join(side(inst.relations[n.edge].df.select(*n.attrs), inst.rows[n.edge] > BROADCAST_ROWS), list(n.attrs), "left_semi")
    for a, c in (z or {}).items():
        out = out.filter(F.col(a) == F.col(c))
    return out
