import pytest

from joinsampler.llm import chat


@pytest.mark.parametrize("step", [1, 1000, None])
def test_long_and_sparse_dialogues_are_rendered_whole(spark, step):
    said = [(i, "system" if i == 0 else "eve" if i == 1 else ("ann", "bob")[i % 2], f"turn {i:05d}") for i in range(1500)]
    rows = [(c, None if step is None else i * step, r, t) for c in (1, 2, None) for i, r, t in said]
    df = spark.createDataFrame([*rows, rows[7]], "conv_id long, turn long, role string, text string").repartition(3)
    got = {(r["conv_id"], r["speaker"]): r for r in chat.rotate_perspectives(df).collect()}
    assert set(got) == {(c, s) for c in (1, 2, None) for s in ("ann", "bob", "eve")}
    order = [(r, t) for _, r, t in (said if step else sorted(said, key=lambda x: (x[1], x[2])))]
    for (_, speaker), r in got.items():
        assert (r["rendered"], r["mask"]) == chat.render(order, speaker)
        assert (r["n_turns"], r["n_own"]) == (1500, sum(role == speaker for role, _ in order))
