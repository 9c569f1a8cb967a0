import pytest
from pyspark.sql import functions as F

from joinsampler.functions.scratch import keeper
from joinsampler.operators.index import conj_size
from joinsampler.operators.refresh import LiveIndex
from joinsampler.operators.sample import sample_conj
from joinsampler.relation import MULT, JoinInstance, Relation

ROWS = {"R": [(i % 3, i) for i in range(9)], "S": [(i, i % 4) for i in range(9)], "T": [(i % 4, i) for i in range(8)]}
ATTRS = {"R": ("a", "b"), "S": ("b", "c"), "T": ("c", "d")}


def relation(spark, e, rows, semantics="set"):
    return Relation.of(spark.createDataFrame(rows, [*ATTRS[e]]), {a: a for a in ATTRS[e]}, semantics)


def sizes(spark, index):
    ask = spark.createDataFrame([(a, a) for a in range(5)], "op_id long, a long")
    return {r["op_id"]: int(r["total"]) for r in conj_size(index, ask).collect()}


def by_join(inst):
    full = inst.full_join()
    n = F.sum(MULT) if MULT in full.columns else F.count(F.lit(1))
    got = {r["a"]: int(r["n"]) for r in full.groupBy("a").agg(n.alias("n")).collect()}
    return {a: got.get(a, 0) for a in range(5)}


@pytest.mark.parametrize("semantics", ["set", "bag"])
def test_appends_rebuild_what_they_can_change(spark, semantics):
    live = LiveIndex(JoinInstance({e: relation(spark, e, ROWS[e], semantics) for e in ROWS}), ["a"], keeper("live"))
    before, first, made = live.index, sizes(spark, live.index), live.cache.made
    assert first == by_join(live.index.inst)
    old = spark.createDataFrame([(4, 1), (0, 0), (4, 1)], "a long, b long")  # a new row twice, and one that is there
    live.append({"R": old})
    assert live.cache.made * 3 == made  # the root alone: one relation of three
    assert sizes(spark, live.index) == by_join(live.index.inst) != first
    live.append({"T": spark.createDataFrame([(1, 50), (3, 51)], "c long, d long")})
    assert live.cache.made == made  # the leaf and all above it
    after = sizes(spark, live.index)
    assert after == by_join(live.index.inst)
    ask = spark.createDataFrame([(4, 4, after[4] * 40)], "op_id long, a long, k long")
    drawn = sample_conj(live.index, ask, seed=2, nil_rows=False)
    full = live.index.inst.full_join().filter("a = 4").select("a", "b", "c", "d")
    assert drawn.select("a", "b", "c", "d").distinct().subtract(full).isEmpty()
    assert drawn.select("a", "b", "c", "d").distinct().count() == full.distinct().count()
    assert sizes(spark, before) == first
    with pytest.raises(KeyError):
        live.append({"X": old})


def test_a_stream_of_deltas(spark, tmp_path):
    live = LiveIndex(JoinInstance({e: relation(spark, e, ROWS[e]) for e in ROWS}), ["a"], keeper("followed"))
    for rows in ([(4, 1)], [(4, 2), (4, 1)]):  # a row that comes again counts once
        spark.createDataFrame(rows, "a long, b long").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema("a long, b long").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    index = live.follow("R", stream, str(tmp_path / "progress"))
    assert live.appends == 2
    assert index.inst.relations["R"].df.count() == len(ROWS["R"]) + 2
    assert sizes(spark, index) == by_join(index.inst)
