import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline
from joinsampler.llm import near_copies, simhash


def shingles(text, k=5):
    w = (text or "").lower().split()
    n = min(k, len(w))
    return frozenset(tuple(w[i : i + n]) for i in range(len(w) - n + 1)) if w else frozenset()


def brute_force(rows):
    """The smallest id of each component of the pairs with a 5-word Jaccard similarity of 0.8."""
    sets, up = {i: shingles(t) for i, t in rows}, {i: i for i, _ in rows}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in sets.items():
        for j, b in sets.items():
            if i < j and 5 * min(len(a), len(b)) >= 4 * max(len(a), len(b)) and 5 * len(a & b) >= 4 * len(a | b):
                x, y = sorted((root(i), root(j)))
                up[y] = x
    return {i: root(i) for i in sets}


def changed(rng, words, n):
    words = list(words)
    for at in rng.choice(len(words), n, replace=False):
        words[at] = f"z{rng.integers(10**9)}"
    return " ".join(words)


@pytest.fixture(scope="module")
def texts():
    rng = np.random.default_rng(11)
    base = [f"w{i}" for i in rng.integers(0, 5000, 400)]
    out = ["", " \n", None, "one", "One ", "one two", " ".join(base), " ".join(base).upper()]
    out += [changed(rng, base, int(n)) for n in rng.integers(1, 25, 60)]  # a crowd, some within 0.8 of others only
    for _ in range(25):
        other = [f"w{i}" for i in rng.integers(0, 5000, int(rng.integers(5, 200)))]
        out += [" ".join(other), changed(rng, other, 1), changed(rng, other, max(1, len(other) // 40)), " ".join(other + base[:20])]
    return list(enumerate(out))


@pytest.mark.parametrize("small", [3, 12])
def test_every_similar_pair_is_linked(spark, texts, monkeypatch, small):
    monkeypatch.setattr(near_copies, "SMALL", small)
    df = spark.createDataFrame(texts, "doc_id long, text string").repartition(3)
    got = {r["doc_id"]: r["component_id"] for r in near_copies.near_copies(df).collect()}
    assert got == brute_force(texts)
    assert near_copies.near_copies(df.filter("1 = 0")).count() == 0


def test_stage_drops_ordinary_near_copies(spark):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet").filter("doc_id is not null")
    left = dict(corpus_pipeline.STAGES)["simhash near-dedup"](spark, docs, sf)
    want = {i for i, r in brute_force([(r["doc_id"], r["text"]) for r in docs.collect()]).items() if i == r}
    assert {r["doc_id"] for r in left.select(F.col("doc_id")).collect()} == want


def test_stage_drops_what_fingerprints_link(spark):
    """Many repeats of one passage: fingerprints link what has no similar set of shingles, and other links go on from there."""
    rng = np.random.default_rng(5)
    words = [f"w{i}" for i in rng.integers(0, 5000, 40)]
    tail = [f"t{i}" for i in range(60)]
    long = " ".join(words * 400)
    other = " ".join(words * 400 + tail)
    far = [" ".join(f"v{i}" for i in rng.integers(0, 5000, 60)) for _ in range(3)]
    near = changed(rng, words * 400 + tail, 1)
    rows = list(enumerate([far[0], long, other, near, far[1], far[2], far[1], None, ""]))
    assert (simhash.fingerprint(long) ^ simhash.fingerprint(other)).bit_count() <= simhash.RADIUS
    assert not 5 * len(shingles(long) & shingles(other)) >= 4 * len(shingles(long) | shingles(other))
    docs = spark.createDataFrame([(i, t, "en", "web", 1) for i, t in rows], "doc_id long, text string, lang string, source string, n_chars long")
    left = dict(corpus_pipeline.STAGES)["simhash near-dedup"](spark, docs, None)
    assert sorted(r["doc_id"] for r in left.collect()) == [0, 1, 4, 5, 7]
