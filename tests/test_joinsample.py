import pytest

from joinsampler.functions.scratch import new_path
from joinsampler.functions.stats import chi_square_limit, chi_square_uniform
from joinsampler.operators.index import build_index, save_index
from joinsampler.relation import JoinInstance, Relation
from joinsampler.sources.joinsample import register, samples


def test_filters_of_a_reader_become_conditions(spark):
    r = spark.createDataFrame([(f"g{i % 2}", i) for i in range(8)], "a string, b long")
    s = spark.createDataFrame([(i, j) for i in range(8) for j in range(1 + i % 3)], "b long, c long")
    inst = JoinInstance({"R": Relation.of(r, {"a": "a", "b": "b"}), "S": Relation.of(s, {"b": "b", "c": "c"})})
    register(spark)
    for chunk in (2, 1000):
        path = new_path(spark, "source")
        save_index(build_index(inst, ["a"], chunk=chunk), path)
        drawn = samples(spark, path, {"a": "g1"}, 3000, 5)
        assert drawn.columns == ["draw", "a", "b", "c"]
        counts = drawn.groupBy("a", "b", "c").count().cache()
        results = inst.full_join().filter("a = 'g1'")
        assert {tuple(x)[:3] for x in counts.collect()} == {tuple(x) for x in results.collect()}
        assert chi_square_uniform(counts, results.count()) < chi_square_limit(results.count() - 1)
    assert samples(spark, path, {"a": "none"}, 10).count() == 0
    assert 0 < samples(spark, path, {"a": "g0"}, 100).filter("b > 3").count() < 100
    with pytest.raises(Exception, match="equality"):
        samples(spark, path, {}, 10).count()
