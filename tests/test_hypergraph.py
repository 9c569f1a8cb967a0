import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from joinsampler.plans.hypergraph import (
    CyclicJoinError,
    InfeasiblePatternError,
    SchemaGraph,
    all_join_trees,
    breakable_edges,
    build_join_tree,
    components,
    connexity,
    covering_edges,
    find_z_path,
    is_z_path,
    subsets,
)
from joinsampler.plans.planner import plan_pattern
from joinsampler.workloads import EXAMPLE

G = SchemaGraph.of(EXAMPLE)


def test_example_has_three_join_trees():
    assert G.is_acyclic()
    assert len(all_join_trees(G)) == 3
    assert build_join_tree(G).verify()


@pytest.mark.parametrize(("z", "ok"), [("", True), ("E", True), ("AE", False), ("ACE", True), ("ACEH", True), ("ACEHI", False), ("ACEHF", True)])
def test_printed_answers(z, ok):
    assert connexity(G, z).ok is ok


def test_all_patterns_on_every_tree():
    for t in all_join_trees(G):
        assert sum(connexity(G, z, t).ok for z in subsets(G.attrs)) == 262


def test_components_and_paths():
    t = build_join_tree(G)
    assert {(frozenset(c.nodes), "".join(sorted(c.z))) for c in components(t, "ACEHF")} == {(frozenset({"EGH", "GI"}), "EH"), (frozenset({"ABC"}), "AC"), (frozenset({"CDE"}), "CE"), (frozenset({"EFJ"}), "EF")}
    broken = breakable_edges(t, "ACEHF")
    assert frozenset({"ABC", "CDE"}) in broken
    assert frozenset({"EGH", "GI"}) not in broken
    assert is_z_path(G, "ACEHI", list("HGI"))
    assert is_z_path(G, "ACEHI", list("EGI"))
    assert not is_z_path(G, "ACEHI", list("ABDGI"))  # B and D share no relation
    assert find_z_path(G, "AE") == ["A", "C", "E"]
    assert find_z_path(G, "ACEHF") is None
    assert [z for z in ("", "E", "AE", "ACE") if covering_edges(G, z)] == ["", "E"]


def test_refusals():
    with pytest.raises(CyclicJoinError) as e:
        build_join_tree(SchemaGraph.of({"AB": "AB", "BC": "BC", "CA": "CA"}))
    assert len(e.value.core) == 3
    with pytest.raises(InfeasiblePatternError) as f:
        plan_pattern(G, "AE")
    assert f.value.path == ["A", "C", "E"]
    assert SchemaGraph.of({"AB": "AB", "CD": "CD"}).is_acyclic()


@settings(max_examples=60, deadline=None)
@given(st.lists(st.sets(st.sampled_from("ABCDEF"), min_size=1, max_size=4), min_size=1, max_size=5), st.sets(st.sampled_from("ABCDEF"), max_size=4))
def test_three_criteria_agree_on_random_graphs(edges, z):
    g = SchemaGraph.of({f"e{i}": "".join(sorted(e)) for i, e in enumerate(edges)})
    if g.is_acyclic():
        for t in all_join_trees(g):
            connexity(g, z & g.attrs, t)  # raises if the criteria disagree
    else:
        with pytest.raises(CyclicJoinError):
            build_join_tree(g)
