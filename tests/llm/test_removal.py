import numpy as np

from joinsampler.llm.removal import group_of, with_groups


def test_spark_and_python_agree_on_groups(spark):
    rng = np.random.default_rng(2)
    ids = [32161743, 64323486, 96485229, 128646972, 0, -1, -(2**63), 2**63 - 1, *rng.integers(-(2**63), 2**63, 2000).tolist()]
    rows = spark.createDataFrame([(i,) for i in ids], "doc_id long")
    for groups in (8, 64, 1000):
        got = {r["doc_id"]: r["g"] for r in with_groups(rows, groups).collect()}
        assert got == dict(zip(ids, group_of(np.array(ids, np.int64), groups).tolist(), strict=True))
