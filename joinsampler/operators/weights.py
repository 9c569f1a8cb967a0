"""Subjoin weights: how many results of the subtree below a tuple contain it, without joining anything."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.rng import BIG
from ..functions.scratch import in_parallel
from ..plans.planner import ComponentPlan, NodePlan, plan_component
from ..relation import MULT, JoinInstance
from .primitives import BROADCAST_ROWS, side


def message(node: DataFrame, shared: tuple[str, ...], child: str) -> DataFrame:
    """One row for each value of the shared attributes: total weight, rows, and whether all weights are equal.

    Partial aggregation before the shuffle keeps a hot key at a row for each task.
    """
    totals = [F.sum("w").cast(BIG).alias(f"tot_{child}"), F.count(F.lit(1)).alias(f"deg_{child}"), (F.min("w") == F.max("w")).alias(f"unit_{child}")]
    return node.groupBy(*shared).agg(*totals) if shared else node.agg(*totals).filter(f"deg_{child} > 0")


def weighted_nodes(inst: JoinInstance, comp: ComponentPlan, keep: Callable[[DataFrame, str], DataFrame] | None = None, rows: dict[str, int] | None = None) -> dict[str, DataFrame]:
    """edge -> its live tuples with weight ``w`` and, for every child, the total, rows and evenness of its matches.

    From the leaves up: a leaf weighs 1 (or its multiplicity), an inner tuple the product over its children of
    the total weight of their matching tuples. A tuple that misses a child is dead and is dropped, so that only
    positive weights remain. ``keep`` may cut the lineage of each node's table; it is called for all nodes of
    one height at a time, from several threads. ``rows`` of the relations, if they are known, tell which messages are
    never broadcast.
    """
    out: dict[str, DataFrame] = {}

    def weigh(n: NodePlan) -> DataFrame:
        r = inst.relations[n.edge]
        df = r.df
        for a in n.shared:
            df = df.filter(F.col(a).isNotNull())
        df = df.withColumn("w", F.col(MULT).cast(BIG) if r.semantics == "bag" else F.lit(1).cast(BIG)).drop(MULT)
        for c in n.children:
            child = comp.node(c)
            m = message(out[c], child.shared, c)
            df = df.join(side(m, (rows or {}).get(c, 0) > BROADCAST_ROWS), list(child.shared)) if child.shared else df.crossJoin(F.broadcast(m))
            df = df.withColumn("w", (F.col("w").cast("decimal(19,0)") * F.col(f"tot_{c}").cast("decimal(19,0)")).cast(BIG))
        extra = [f"{k}_{c}" for c in n.children for k in ("tot", "deg", "unit")]
        df = df.select(*n.attrs, "w", *extra)
        return keep(df, n.edge) if keep else df

    height: dict[str, int] = {}
    for n in reversed(comp.preorder):
        height[n.edge] = 1 + max((height[c] for c in n.children), default=-1)
    for level in range(max(height.values()) + 1):
        nodes = [n for n in comp.preorder if height[n.edge] == level]
        out |= zip((n.edge for n in nodes), in_parallel(inst.spark, [partial(weigh, n) for n in nodes]) if keep else map(weigh, nodes), strict=True)
    return {n.edge: out[n.edge] for n in comp.preorder}


def join_size(inst: JoinInstance) -> DataFrame:
    """One row: ``join_size``, the number of results (with multiplicity for bags)."""
    names = list(inst.relations)
    comp = plan_component(inst.tree, names, (), names[0])
    root = weighted_nodes(inst, comp)[comp.root]
    return root.agg(F.coalesce(F.sum("w"), F.lit(0)).cast(BIG).alias("join_size"))


def participation(inst: JoinInstance, edge: str) -> DataFrame:
    """Every tuple of ``edge`` that is in some result, with ``w``: the number of results it is in."""
    comp = plan_component(inst.tree, list(inst.relations), (), edge)
    return weighted_nodes(inst, comp)[edge].select(*comp.node(edge).attrs, "w")
