"""A part of the registered queries against their SQL twins on the smallest tables."""

import os
from pathlib import Path

import duckdb
import pytest

import __spark_entry__ as entry_module
from joinsampler import queries as core

SF = "/root/testdata/sf0.001"
NAMES = ["datasource_sample", "index_refresh_w1", "g_connexity_tpch", "join_size_w2", "participation_w2", "conj_size_w1_seg", "alias_mass_w2", "direct_access_w3", "enumeration_schedule", "relation_bag_projection", "range_locate", "distributed_rank_orders", "set_intersect_all", "fn_hash_portable", "stream_tumbling"]

#: Queries that had worked on literal rows.
ON_TABLES = ["enumeration_schedule", "g_connexity_example3", "g_connexity_tpch", "g_components_example15", "g_witness_paths", "g_cyclic_refused", "join_trees_example1"]


@pytest.fixture(scope="module")
def duck():
    c = duckdb.connect()
    for p in Path(SF).glob("*.parquet"):
        c.sql(f"CREATE VIEW {p.stem} AS SELECT * FROM '{p}'")
    return c


@pytest.mark.parametrize("name", NAMES)
def test_query_equals_sql(spark, duck, name):
    df = core.queries()[name](spark, SF)
    want = duck.execute(core.oracle_sql()[name])
    cols = [d[0] for d in want.description]
    assert sorted(cols) == sorted(df.columns)
    flat = lambda v: int(v) if hasattr(v, "as_tuple") else v
    assert sorted(map(repr, ([flat(r[c]) for c in sorted(cols)] for r in df.collect()))) == sorted(map(repr, ([flat(r[cols.index(c)]) for c in sorted(cols)] for r in want.fetchall())))


@pytest.mark.parametrize("name", ON_TABLES)
def test_query_reads_a_table(spark, duck, name):
    assert core.queries()[name](spark, SF).inputFiles()
    test_query_equals_sql(spark, duck, name)


def test_entry_and_registry(spark):
    assert entry_module.entry(spark).count() == 40
    assert set(core.oracle_sql()) <= set(core.queries())
    assert set(entry_module.oracle_sql()) <= set(entry_module.queries())


def test_nothing_else_imports_the_operators_folder():
    root = Path(core.__file__).parent
    for p in root.rglob("*.py"):
        if "llm" not in p.relative_to(root).parts:
            text = p.read_text()
            assert "joinsampler.llm" not in text, p
            assert "from .llm" not in text, p
            assert "from ..llm" not in text, p
    assert os.path.exists(root / "plans" / "hypergraph.py")
