"""From a pattern of condition attributes to the plan that build and draw follow."""

from __future__ import annotations

import json
from collections.abc import Iterable, Mapping
from dataclasses import asdict, dataclass

from .hypergraph import InfeasiblePatternError, JoinTree, SchemaGraph, build_join_tree, connexity, covering_edges


@dataclass(frozen=True)
class NodePlan:
    """One relation: its parent in the component, the attributes both share, and what it adds."""

    edge: str
    parent: str | None
    shared: tuple[str, ...]
    attrs: tuple[str, ...]
    children: tuple[str, ...]


@dataclass(frozen=True)
class ComponentPlan:
    root: str
    z: tuple[str, ...]
    preorder: tuple[NodePlan, ...]

    def node(self, edge: str) -> NodePlan:
        return next(n for n in self.preorder if n.edge == edge)


@dataclass(frozen=True)
class PatternPlan:
    z: tuple[str, ...]
    case: int
    components: tuple[ComponentPlan, ...]

    def to_json(self) -> str:
        return json.dumps(asdict(self))


def root_component(tree: JoinTree, nodes: Iterable[str], z: Iterable[str], rows: Mapping[str, int] | None = None) -> str:
    """An edge that covers the component's part of z; of several, the one with the fewest rows."""
    z, nodes = frozenset(z), list(nodes)
    covers = [n for n in nodes if z <= tree.graph.by_name[n]]
    return min(covers, key=lambda n: ((rows or {}).get(n, 0), nodes.index(n)))


def plan_component(tree: JoinTree, nodes: Iterable[str], z: Iterable[str], root: str) -> ComponentPlan:
    nodes, g = set(nodes), tree.graph
    order: list[NodePlan] = []

    def visit(n: str, parent: str | None) -> None:
        kids = tuple(m for m in tree.near[n] if m in nodes and m != parent and frozenset((n, m)) in tree.links)
        shared = tuple(sorted(tree.shared(n, parent))) if parent else ()
        order.append(NodePlan(n, parent, shared, tuple(sorted(g.by_name[n])), kids))
        for m in kids:
            visit(m, n)

    visit(root, None)
    return ComponentPlan(root, tuple(sorted(z)), tuple(order))


def plan_pattern(g: SchemaGraph, z: Iterable[str], rows: Mapping[str, int] | None = None, tree: JoinTree | None = None) -> PatternPlan:
    """Case 1: one component, rooted at an edge that covers z. Case 2: the pieces between breakable edges.

    Raises :class:`InfeasiblePatternError` with a witness, or :class:`CyclicJoinError`.
    """
    z = frozenset(z)
    tree = tree or build_join_tree(g)
    said = connexity(g, z, tree)
    if not said.ok:
        raise InfeasiblePatternError(z, said.path or [])
    if covering_edges(g, z):
        names = [n for n, _ in g.edges]
        return PatternPlan(tuple(sorted(z)), 1, (plan_component(tree, names, z, root_component(tree, names, z, rows)),))
    return PatternPlan(tuple(sorted(z)), 2, tuple(plan_component(tree, c.nodes, c.z, root_component(tree, c.nodes, c.z, rows)) for c in said.components))
