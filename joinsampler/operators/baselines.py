"""What the samplers are compared with: materialise, rebuild, reject, shuffle, and sampling the inputs."""

from __future__ import annotations

from collections.abc import Iterable, Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.rng import BITS, random60
from ..plans.hypergraph import connexity, subsets
from ..relation import JoinInstance
from .index import PatternIndex, build_index
from .primitives import rank_by_number
from .sample import sample_conj, sample_join


def baseline_materialize(inst: JoinInstance, condition: Mapping[str, object], k: int, seed: int) -> DataFrame:
    """The full join, filtered, numbered, then ``k`` numbers at random: draw, attributes. Costs the whole join."""
    rows = inst.full_join()
    for a, v in condition.items():
        rows = rows.filter(F.col(a) == F.lit(v))
    attrs = sorted(inst.graph.attrs)
    rows = rank_by_number(rows.withColumn("_h", random60(seed, *(F.col(a) for a in attrs), "order")), "_h", attrs, 1 << (BITS - 10), "_n")
    n = rows.count()
    draws = rows.sparkSession.range(k).select(F.col("id").alias("draw"), (random60(seed, F.col("id"), "bucket") % F.lit(max(1, n))).alias("_n"))
    return draws.join(rows, "_n").select("draw", *attrs)


def baseline_rebuild(inst: JoinInstance, condition: Mapping[str, object], k: int, seed: int) -> DataFrame:
    """Push the condition into the relations and build a sampler for what is left: exact for any pattern, O(IN) a query."""
    return sample_join(inst.select(condition), k, seed)


def baseline_reject(index: PatternIndex, request: DataFrame, condition: Mapping[str, object], k: int, seed: int, rounds: int = 8) -> tuple[DataFrame, int]:
    """Draw from a wider selection and keep what meets the condition: (op_id, draw, attributes), draws used.

    The first ``k`` that fit, in draw order. Raises when ``rounds`` are used up: a condition without results
    would never end.
    """
    draws = 4 * k
    for _ in range(rounds):
        s = sample_conj(index, request.withColumn("k", F.lit(draws).cast("long")), seed, nil_rows=False)
        for a, v in condition.items():
            s = s.filter(F.col(a) == F.lit(v))
        if s.count() >= k:
            return rank_by_number(s, "draw", [], 100_000, "_rank").filter(F.col("_rank") < k).drop("is_nil", "_rank"), draws
        draws *= 8
    raise RuntimeError(f"no {k} results in {draws} draws")


def largest_feasible(inst: JoinInstance, z: Iterable[str]) -> frozenset[str]:
    """The largest part of an infeasible pattern that an index can serve; the rest is left to rejection."""
    return max((s for s in subsets(z) if connexity(inst.graph, s, inst.tree).ok), key=lambda s: (len(s), sorted(s)))


def sample_infeasible(inst: JoinInstance, condition: Mapping[str, object], k: int, seed: int) -> DataFrame:
    """Sampling for patterns without an index: reject on the largest feasible part, or rebuild if that finds too little."""
    spark = next(iter(inst.relations.values())).df.sparkSession
    part = sorted(largest_feasible(inst, condition))
    index = build_index(inst, part)
    types = {f.name: f.dataType for c in index.parts for f in c.sizes.schema}
    request = spark.range(1).select(F.col("id").alias("op_id"), *(F.lit(condition[a]).cast(types[a]).alias(a) for a in part))
    try:
        return baseline_reject(index, request, condition, k, seed, 3)[0].select("draw", *index.attrs)
    except RuntimeError:
        return baseline_rebuild(inst, condition, k, seed).filter("not is_nil").select("draw", *index.attrs)


def baseline_shuffle(reported: DataFrame, seed: int) -> DataFrame:
    """Every result in the order of a keyed hash: a random permutation that costs all before the first output."""
    attrs = [c for c in reported.columns if c != "op_id"]
    return rank_by_number(reported.withColumn("_h", random60(seed, *(F.col(a) for a in attrs), "permute")), "_h", attrs, 1 << (BITS - 10), "ord").select("ord", *attrs)


def baseline_tablesample(inst: JoinInstance, share: float, seed: int) -> DataFrame:
    """Keep each input tuple with probability ``share``, then join: every result is equally likely, but results
    that have a tuple in common come and go together."""
    from ..relation import Relation

    cut = int(share * (1 << BITS))
    return JoinInstance({n: Relation(r.df.filter(random60(seed, *(F.col(a) for a in r.attrs), n) < cut), r.attrs, r.semantics) for n, r in inst.relations.items()}).full_join()
