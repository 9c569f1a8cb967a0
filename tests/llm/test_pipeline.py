import zlib
from collections import defaultdict

import duckdb
import pyarrow as pa

import corpus_pipeline
from joinsampler.llm import oracles, quality
from test_near_copies import brute_force
from test_operators import benchmark_words

SF = "/root/testdata/sf0.001"


def test_pipeline_against_brute_force(spark):
    """Every stage recomputed without Spark: scores by numpy, near copies by all pairs, windows by dictionary, the mix by DuckDB."""
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    assert [n for n, _ in corpus_pipeline.STAGES] == ["quality classifier", "simhash near-dedup", "benchmark decontamination", "source mixing", "sharding"]
    left = {r["doc_id"]: r for r in docs.collect()}
    scorer = quality.train(docs, spark.read.parquet(f"{SF}/labels.parquet"))
    kept = scorer.score(quality.features(pa.array([r["text"] for r in left.values()], pa.string()))) >= quality.THRESHOLD
    left = {i: r for (i, r), good in zip(left.items(), kept, strict=True) if good}
    left = {i: left[i] for i, first in brute_force([(i, r["text"]) for i, r in left.items()]).items() if i == first}
    windows = set()
    for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect():
        w = benchmark_words(r["text"])
        n = min(10, len(w))
        windows |= {tuple(w[k : k + n]) for k in range(len(w) - n + 1)} if n else set()
    sizes = {len(w) for w in windows}
    clean = lambda w: not any(tuple(w[k : k + n]) in windows for n in sizes for k in range(len(w) - n + 1))
    left = {i: r for i, r in left.items() if clean(benchmark_words(r["text"]))}
    names = ["doc_id", "text", "lang", "source", "n_chars"]
    documents = pa.table({c: [r[c] for r in left.values()] for c in names})  # noqa: F841  DuckDB reads it
    mixed = {r[0] for r in duckdb.sql("SELECT doc_id FROM (" + oracles._mixing(90, 1) + ")").fetchall()}
    assert 0 < len(mixed) < len(left)

    got = corpus_pipeline.run(spark, SF).collect()
    assert sorted(r["doc_id"] for r in got) == sorted(mixed)
    slots, loads, groups = defaultdict(list), defaultdict(int), defaultdict(set)
    for r in got:
        raw = left[r["doc_id"]]["text"].encode()
        assert (r["size"], r["text_crc32"]) == (len(raw) + 1, zlib.crc32(raw))
        slots[r["shard"]].append(r["slot"])
        loads[r["shard"]] += r["size"]
        groups[raw].add(r["shard"])
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert all(len(s) == 1 for s in groups.values())
    # longest first, one by one
    want = [0] * 8
    for size in sorted((r["size"] for r in got), reverse=True):
        want[want.index(min(want))] += size
    assert max(loads.values()) <= 1.01 * max(want)
    assert min(loads.values()) >= 0.99 * min(want)


def test_columns_of_the_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        assert stage(spark, docs, SF).columns == docs.columns, name
