"""Direct access: the t-th result in lexicographic order, and the sampler that is built on it."""

from __future__ import annotations

from collections.abc import Iterable
from dataclasses import dataclass
from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.rng import BIG, below, random60
from ..functions.scratch import in_parallel, materialize
from ..plans.planner import ComponentPlan, plan_pattern
from ..relation import JoinInstance
from .primitives import bin_width, explode_draws, locate, prefix_sum, quotient
from .weights import weighted_nodes


@dataclass
class DirectAccess:
    plan: ComponentPlan
    order: list[str]
    nodes: dict[str, DataFrame]
    starts: dict[str, DataFrame]  # of children with a shared key: key, start
    widths: dict[str, int]
    total: int


def build_direct(inst: JoinInstance, z: Iterable[str] = ()) -> DirectAccess:
    """Cumulative weights of every node over all its tuples: the root's with z first, a child's with its shared key first.

    For patterns that one relation covers. The order is z, the root's other attributes, then each child's own in
    pre-order. Where a key starts is kept beside a child's tuples, so that no key is summed up in one task.
    """
    plan = plan_pattern(inst.graph, z, None, inst.tree)
    if len(plan.components) != 1:
        raise NotImplementedError("several relations cover the pattern: use build_direct_parts")
    return _build(inst, plan.components[0])


def build_direct_parts(inst: JoinInstance, z: Iterable[str] = ()) -> list[DirectAccess]:
    """Direct access for any feasible pattern: one structure for each component that the constants cut off."""
    plan = plan_pattern(inst.graph, z, None, inst.tree)
    return in_parallel(inst.spark, [partial(_build, inst, c) for c in plan.components])


def _build(inst: JoinInstance, comp: ComponentPlan) -> DirectAccess:
    z = tuple(sorted(comp.z))
    weighted, order, seen = weighted_nodes(inst, comp), [], set()
    orders: dict[str, list[str]] = {}
    for n in comp.preorder:
        new = [*(a for a in z if n.parent is None), *(a for a in n.attrs if a not in seen and (n.parent is not None or a not in z))]
        seen |= set(n.attrs)
        order += new
        orders[n.edge] = [*n.shared, *new]

    def table(e: str) -> tuple[DataFrame, int, DataFrame | None]:
        rows, shared = materialize(prefix_sum(weighted[e], orders[e], "w", "cum"), f"direct-{e}"), comp.node(e).shared
        start = materialize(rows.groupBy(*shared).agg(F.min("cum").cast(BIG).alias("start")), f"starts-{e}") if shared and e != comp.root else None
        return rows, bin_width(rows), start

    tables = dict(zip(orders, in_parallel(inst.spark, [partial(table, e) for e in orders]), strict=True))
    total = int(tables[comp.root][0].agg(F.coalesce(F.sum("w"), F.lit(0))).first()[0])
    return DirectAccess(comp, order, {e: t[0] for e, t in tables.items()}, {e: t[2] for e, t in tables.items() if t[2] is not None}, {e: t[1] for e, t in tables.items()}, total)


def access(da: DirectAccess, ranks: DataFrame, rank: str = "t") -> DataFrame:
    """``ranks`` (with 1-based ``t``) and the attributes of the t-th result; ranks out of range give no row."""
    p = ranks.filter(F.col(rank).between(1, da.total)).withColumn("_r", (F.col(rank) - 1).cast(BIG))
    pos: dict[str, str] = {}
    for n in da.plan.preorder:
        totals = [F.col(f"tot_{c}").alias(f"_tot_{c}") for c in n.children]
        rows = da.nodes[n.edge].select(*(F.col(a).alias(f"_n_{a}") for a in n.attrs), F.col("cum").alias("_cum"), F.col("w").alias("_w"), *totals)
        at = F.col("_r" if n.parent is None else pos[n.edge])
        if n.edge in da.starts:
            s = da.starts[n.edge].select(*(F.col(a).alias(f"_s_{a}") for a in n.shared), F.col("start").alias("_start"))
            p = p.join(s, [F.col(f"_v_{a}") == F.col(f"_s_{a}") for a in n.shared]).drop(*(f"_s_{a}" for a in n.shared))
            at = at + F.col("_start")
        p = locate(p, at, rows, da.widths[n.edge]).withColumn("_rest", (F.col("_at") - F.col("_cum")).cast(BIG))
        for k, c in enumerate(n.children):  # the first child is the most significant digit
            step = F.lit(1).cast(BIG)
            for later in n.children[k + 1 :]:
                step = (step.cast("decimal(19,0)") * F.col(f"_tot_{later}").cast("decimal(19,0)")).cast(BIG)
            pos[c] = f"_at_{c}"
            p = p.withColumn(pos[c], quotient(F.col("_rest"), step) % F.col(f"_tot_{c}"))
        p = p.withColumns({f"_v_{a}": F.col(f"_n_{a}") for a in n.attrs}).drop("_at", "_cum", "_w", "_rest", "_start", *(f"_n_{a}" for a in n.attrs), *(f"_tot_{c}" for c in n.children))
    return p.select(*ranks.columns, *(F.col(f"_v_{a}").alias(a) for a in da.order))


def block_by_prefix(da: DirectAccess, requests: DataFrame) -> DataFrame:
    """op_id, t1, t2: the ranks of each request's selection, from cumulative totals; nothing for an empty one."""
    z = list(da.plan.z)
    root = da.nodes[da.plan.root].groupBy(*z).agg(F.min("cum").alias("_c"), F.sum("w").alias("_s"))
    out = requests.join(root, z) if z else requests.crossJoin(root)
    return out.select("op_id", (F.col("_c") + 1).cast(BIG).alias("t1"), (F.col("_c") + F.col("_s")).cast(BIG).alias("t2"))


def block_by_bisect(da: DirectAccess, requests: DataFrame, fan_out: int = 16) -> DataFrame:
    """The same by search over direct access: each round is one batch of accesses for all requests and both ends.

    ``fan_out`` 2 is binary search. A larger one asks for ``fan_out - 1`` ranks at once and needs fewer rounds,
    which cost a job each, for more accesses. Requests with a null constant have no block.
    """
    z = list(da.plan.z)
    if not z:
        return block_by_prefix(da, requests)
    key = lambda p: F.struct(*(F.col(f"{p}{a}") for a in z))
    p = requests.dropna(subset=z).select("op_id", *(F.col(a).alias(f"q_{a}") for a in z), F.explode(F.array(F.lit(False), F.lit(True))).alias("upper"))
    p = p.withColumns({"lo": F.lit(1).cast("long"), "hi": F.lit(da.total + 1).cast("long")})
    kept, width = p.columns, da.total
    while width > 0:  # all ranges are at most this wide
        step = -(-width // fan_out)
        # the wanted end is in [lo, hi]; ranks at multiples of the step that are still before it move lo behind them
        asked = p.withColumn("t", F.explode(F.expr(f"filter(transform(sequence(1, {fan_out - 1}), i -> lo + i * {step}L - 1), t -> t < hi)")))
        got = access(da, asked.select("op_id", "upper", "t", *(f"q_{a}" for a in z))).withColumns({f"g_{a}": F.col(a) for a in z})
        before = F.when(F.col("upper"), key("g_") <= key("q_")).otherwise(key("g_") < key("q_"))
        met = got.groupBy("op_id", "upper").agg(F.max(F.when(before, F.col("t") + 1)).alias("_lo"), F.min(F.when(~before, F.col("t"))).alias("_hi"))
        p = p.join(met, ["op_id", "upper"], "left").withColumns({"lo": F.coalesce("_lo", "lo"), "hi": F.coalesce("_hi", "hi")}).select(*kept)
        p, width = materialize(p, "bisect"), max(step - 1, width - (fan_out - 1) * step)
    out = p.groupBy("op_id").agg(F.max(F.when(~F.col("upper"), F.col("lo"))).alias("t1"), F.max(F.when(F.col("upper"), F.col("lo"))).alias("t2")).filter("t1 < t2")
    return out.select("op_id", F.col("t1").cast(BIG).alias("t1"), (F.col("t2") - 1).cast(BIG).alias("t2"))


def sample_direct(da: DirectAccess, requests: DataFrame, seed: int, backend: str = "xxhash64", blocks: DataFrame | None = None) -> DataFrame:
    """op_id, draw, attributes: a random rank of the selection's block for each draw, then one access (baseline)."""
    b = blocks if blocks is not None else block_by_prefix(da, requests)
    p = explode_draws(requests.select("op_id", "k").join(b, "op_id"))
    t = F.col("t1") + below(random60(seed, F.col("op_id"), F.col("draw"), "bucket", backend=backend), F.col("t2") - F.col("t1") + 1)
    return access(da, p.select("op_id", "draw", t.cast(BIG).alias("t")))


def _blocks(parts: list[DirectAccess], requests: DataFrame) -> DataFrame:
    """Requests with ``_start{i}`` and ``_size{i}`` of every component and ``_total``; those with an empty one drop out."""
    p, total = requests, F.lit(1).cast(BIG)
    for i, da in enumerate(parts):
        z = list(da.plan.z)
        root = da.nodes[da.plan.root].groupBy(*(F.col(a).alias(f"_z_{a}") for a in z)).agg(F.min("cum").cast(BIG).alias(f"_start{i}"), F.sum("w").cast(BIG).alias(f"_size{i}"))
        p = p.join(root, [F.col(a) == F.col(f"_z_{a}") for a in z]).drop(*(f"_z_{a}" for a in z)) if z else p.crossJoin(F.broadcast(root.filter(f"_size{i} > 0")))
        total = (total.cast("decimal(19,0)") * F.col(f"_size{i}").cast("decimal(19,0)")).cast(BIG)
    return p.withColumn("_total", total)


def access_parts(parts: list[DirectAccess], ranks: DataFrame) -> DataFrame:
    """``ranks`` (z..., 1-based ``t`` within the selection) without z, and the attributes of each selection's t-th result.

    The results of a selection are the product of what its components hold: the rank is split into one digit for
    each, the first component's the most significant. A rank out of range or an empty selection gives no row.
    """
    z = sorted({a for da in parts for a in da.plan.z})
    kept = [c for c in ranks.columns if c not in z]
    return _digits(parts, _blocks(parts, ranks), kept)


def _digits(parts: list[DirectAccess], p: DataFrame, kept: list[str]) -> DataFrame:
    p, names = p.filter((F.col("t") >= 1) & (F.col("t") <= F.col("_total"))), {}
    rest = (F.col("t") - 1).cast(BIG)
    for i in reversed(range(len(parts))):
        p = p.withColumn("_left", rest).withColumn(f"_k{i}", (F.col("_left") % F.col(f"_size{i}") + F.col(f"_start{i}") + 1).cast(BIG)).withColumn("_left", quotient(F.col("_left"), F.col(f"_size{i}")))
        rest = F.col("_left")
    p = p.select(*kept, *(f"_k{i}" for i in range(len(parts))))
    for i, da in enumerate(parts):
        p = access(da, p, f"_k{i}")
        p = p.select(*(c for c in p.columns if c not in da.order), *(F.col(a).alias(f"_c{i}_{a}") for a in da.order))
        names |= {a: f"_c{i}_{a}" for a in da.order}
    return p.select(*kept, *(F.col(c).alias(a) for a, c in names.items()))


def sample_direct_parts(parts: list[DirectAccess], requests: DataFrame, seed: int, backend: str = "xxhash64") -> DataFrame:
    """op_id, draw, attributes: :func:`sample_direct` for any feasible pattern; empty selections give no row."""
    p = explode_draws(_blocks(parts, requests))
    t = below(random60(seed, F.col("op_id"), F.col("draw"), "bucket", backend=backend), F.col("_total")) + 1
    return _digits(parts, p.withColumn("t", t.cast(BIG)), ["op_id", "draw"])
