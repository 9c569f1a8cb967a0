"""The index of one condition pattern: sizes and alias tables of every component."""

from __future__ import annotations

import json
from collections.abc import Callable, Hashable, Iterable
from concurrent.futures import Future
from dataclasses import dataclass, field
from functools import partial
from threading import Lock

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.rng import BIG
from ..functions.scratch import in_parallel, jobs
from ..plans.planner import ComponentPlan, NodePlan, PatternPlan, plan_pattern
from ..relation import JoinInstance
from .alias import CHUNK, build_alias
from .primitives import BROADCAST_ROWS, side
from .weights import weighted_nodes


@dataclass
class ComponentIndex:
    plan: ComponentPlan
    nodes: dict[str, DataFrame]
    sizes: DataFrame  # z..., total, degree, chunks
    alias: dict[str, DataFrame]
    groups: dict[str, DataFrame]
    several: dict[str, bool] = field(default_factory=dict)
    large: dict[str, bool] = field(default_factory=dict)  # edges whose tables are too large to be broadcast


@dataclass
class PatternIndex:
    inst: JoinInstance
    plan: PatternPlan
    parts: list[ComponentIndex]

    @property
    def z(self) -> tuple[str, ...]:
        return self.plan.z

    @property
    def attrs(self) -> list[str]:
        return sorted(self.inst.graph.attrs)

    def tables(self) -> dict[str, DataFrame]:
        out = {}
        for i, c in enumerate(self.parts):
            out[f"{i}.sizes"] = c.sizes
            for e in c.alias:
                out[f"{i}.alias.{e}"], out[f"{i}.groups.{e}"] = c.alias[e], c.groups[e]
        return out


class MessageCache:
    """Tables that patterns over one instance and tree have in common, each made once.

    The weights of a node depend only on the subtree below it and on the attributes it shares with its parent, its
    alias table also on the key of its groups. So a tree has at most two of each for every link, and a root's
    for each pattern. Builds that run side by side wait for the one that makes a table; waits go from a node to
    its subtree, never round. ``asked`` and ``made`` count.
    """

    def __init__(self) -> None:
        self._lock, self._found = Lock(), {}
        self.asked = self.made = 0

    def __call__(self, key: Hashable, make: Callable[[], object]) -> object:
        with self._lock:
            self.asked += 1
            found, mine = self._found.get(key), key not in self._found
            if mine:
                self.made += 1
                found = self._found[key] = Future()
        if mine:
            try:
                found.set_result(make())
            except BaseException as e:
                found.set_exception(e)
        return found.result()

    def without(self, edges: Iterable[str]) -> MessageCache:
        """A cache of the tables that do not depend on any of ``edges``, with counters of its own."""
        out, edges = MessageCache(), frozenset(edges)
        with self._lock:
            out._found = {k: f for k, f in self._found.items() if not edges & _edges(k[1])}
        return out


def _edges(below: tuple) -> frozenset[str]:
    return frozenset((below[0],)).union(*map(_edges, below[2]))


def _subtree(comp: ComponentPlan, edge: str) -> tuple:
    n = comp.node(edge)
    return edge, n.shared, tuple(_subtree(comp, c) for c in n.children)


def _items(n: NodePlan) -> list[str]:
    return [*n.attrs, *(f"{k}_{c}" for c in n.children for k in ("tot", "deg"))]


def build_index(inst: JoinInstance, z: Iterable[str] = (), chunk: int = CHUNK, keep: Callable[[DataFrame, str], DataFrame] | None = None, rows: dict[str, int] | None = None, cache: MessageCache | None = None) -> PatternIndex:
    """Sizes by z and alias tables for the pattern ``z``, linear in the input.

    Raises for infeasible patterns before any data is read. A component is rooted at the smallest relation that
    covers its part of z; ``rows`` are counted if they are not given. ``keep`` (persist, or write and read) is applied
    to every table, from several threads; without it the index is a set of plans that are evaluated with each batch of
    requests. ``cache`` takes over what other patterns of the same instance, chunk and ``keep`` have made.
    """
    z, spark = list(z), inst.spark
    plan_pattern(inst.graph, z, rows, inst.tree)
    rows = rows or inst.rows
    plan = plan_pattern(inst.graph, z, rows, inst.tree)
    keep, several, once = keep or (lambda df, _: df), {e: n > chunk for e, n in rows.items()}, cache or MessageCache()

    def component(i: int, comp: ComponentPlan) -> ComponentIndex:
        tables: dict[str, tuple[Future, Future]] = {}
        with jobs(spark) as submit:

            def node(df: DataFrame, e: str) -> DataFrame:
                n, below = comp.node(e), _subtree(comp, e)
                key = comp.z if n.parent is None else n.shared
                made = once(("node", below), lambda: keep(df, f"{i}.node.{e}"))
                # a node's own tables need nothing from the nodes above it
                pair = submit(lambda: once(("pair", below, key), lambda: build_alias(made, list(key), _items(n), "w", chunk, several[e], not n.children and inst.relations[e].semantics == "set")))
                tables[e] = tuple(submit(partial(once, (kind, below, key), lambda at=at, kind=kind: keep(pair.result()[at], f"{i}.{kind}.{e}"))) for at, kind in enumerate(("alias", "groups")))
                return made

            nodes = weighted_nodes(inst, comp, node, rows)
        alias, groups = {e: a.result() for e, (a, _) in tables.items()}, {e: g.result() for e, (_, g) in tables.items()}
        edges = [n.edge for n in comp.preorder]
        return ComponentIndex(comp, nodes, groups[comp.root], {e: alias[e] for e in edges}, {e: groups[e] for e in edges}, {e: several[e] for e in edges}, {e: rows[e] > BROADCAST_ROWS for e in edges})

    return PatternIndex(inst, plan, in_parallel(spark, [partial(component, i, comp) for i, comp in enumerate(plan.components)]))


def settle(index: PatternIndex) -> PatternIndex:
    """Look up which nodes have groups of several chunks, so that draws skip the chunk level elsewhere."""
    for c in index.parts:
        for e, g in c.groups.items():
            c.several[e] = c.several[e] and not g.filter("chunks > 1").isEmpty()
    return index


def build_many(inst: JoinInstance, patterns: Iterable[Iterable[str]], **options) -> dict[frozenset[str], PatternIndex]:
    """One index for each distinct set of attributes, however many conditions use it; common tables are made once."""
    distinct, cache = list(dict.fromkeys(frozenset(p) for p in patterns)), options.pop("cache", None) or MessageCache()
    return dict(zip(distinct, in_parallel(inst.spark, [partial(build_index, inst, z, cache=cache, **options) for z in distinct]), strict=True))


def conj_size(index: PatternIndex, requests: DataFrame) -> DataFrame:
    """op_id, total: the number of results of each request's selection, from the size tables alone.

    Requests are (op_id, z...). The size of a selection over several components is the product of theirs; a
    missing value or a null constant gives 0.
    """
    out = requests.select("op_id", *index.z)
    names = []
    for i, c in enumerate(index.parts):
        t, names = f"_t{i}", [*names, f"_t{i}"]
        s = side(c.sizes.select(*(F.col(a).alias(f"_s_{a}") for a in c.plan.z), F.col("total").alias(t)), bool(c.plan.z) and c.large[c.plan.root])
        out = out.join(s, [F.col(a) == F.col(f"_s_{a}") for a in c.plan.z], "left").drop(*(f"_s_{a}" for a in c.plan.z)) if c.plan.z else out.join(F.broadcast(s), F.lit(True), "left")
    total = F.lit(1).cast("decimal(19,0)")
    for t in names:
        total = (total * F.coalesce(F.col(t), F.lit(0)).cast("decimal(19,0)")).cast(BIG).cast("decimal(19,0)") if t != names[-1] else (total * F.coalesce(F.col(t), F.lit(0)).cast("decimal(19,0)")).cast(BIG)
    return out.select("op_id", total.cast(BIG).alias("total"))


def all_sizes(index: PatternIndex) -> DataFrame:
    """z..., total for every value of a one-component pattern."""
    (c,) = index.parts
    return c.sizes.select(*c.plan.z, "total")


def save_index(index: PatternIndex, path: str) -> None:
    """Tables as Parquet; the manifest is written last and marks the index as whole."""
    spark = index.parts[0].sizes.sparkSession
    in_parallel(spark, [partial(df.write.mode("overwrite").parquet, f"{path}/{name}") for name, df in index.tables().items()])
    text = json.dumps({"plan": json.loads(index.plan.to_json()), "tables": list(index.tables()), "version": 1})
    spark.createDataFrame([(text,)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/manifest")


def load_index(spark: SparkSession, path: str, inst: JoinInstance) -> PatternIndex:
    manifest = json.loads(spark.read.text(f"{path}/manifest").first()[0])
    plan = plan_pattern(inst.graph, manifest["plan"]["z"], None, inst.tree)
    raw = manifest["plan"]["components"]
    comps = []
    for i, c in enumerate(raw):
        order = tuple(NodePlan(n["edge"], n["parent"], tuple(n["shared"]), tuple(n["attrs"]), tuple(n["children"])) for n in c["preorder"])
        cp = ComponentPlan(c["root"], tuple(c["z"]), order)
        read = lambda kind, e, i=i: spark.read.parquet(f"{path}/{i}.{kind}.{e}")
        alias, groups = {n.edge: read("alias", n.edge) for n in order}, {n.edge: read("groups", n.edge) for n in order}
        comps.append(ComponentIndex(cp, {}, spark.read.parquet(f"{path}/{i}.sizes"), alias, groups, dict.fromkeys(alias, True), dict.fromkeys(alias, True)))
    return PatternIndex(inst, PatternPlan(plan.z, manifest["plan"]["case"], tuple(c.plan for c in comps)), comps)
