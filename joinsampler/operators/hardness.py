"""The reduction that makes infeasible patterns hard: set disjointness as one sampling operation."""

from __future__ import annotations

from collections.abc import Iterable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.hypergraph import SchemaGraph, is_z_path
from ..relation import JoinInstance, Relation
from .sample import sample_join

#: Fixed value: stands for attributes of the pattern that are not ends of the path; sets hold no negative numbers.
OUTSIDE = -1


def disjointness_instance(sets: DataFrame, g: SchemaGraph, z: Iterable[str], path: list[str]) -> JoinInstance:
    """A join instance from a set family (set_id, elem): path ends hold set ids, other attributes of z one symbol,
    all the rest elements. A selection by two set ids has a result if and only if the sets meet."""
    z = frozenset(z)
    if not is_z_path(g, z, path):
        raise ValueError(f"{path} is no witness path")
    ends = (path[0], path[-1])
    value = lambda a: F.col("set_id") if a in ends else F.lit(OUTSIDE).cast("long") if a in z else F.col("elem")
    return JoinInstance({n: Relation(sets.select(*(value(a).alias(a) for a in sorted(attrs))).distinct(), tuple(sorted(attrs))) for n, attrs in g.edges})


def disjoint(inst: JoinInstance, z: Iterable[str], path: list[str], a: int, b: int) -> bool:
    """Whether two sets are disjoint, by one sample of the selection: it is nil if and only if they are."""
    condition = {path[0]: a, path[-1]: b} | {x: OUTSIDE for x in z if x not in (path[0], path[-1])}
    return bool(sample_join(inst.select(condition), 1, 0).first()["is_nil"])
