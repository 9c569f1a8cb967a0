"""Every operator against its definition on small rows with nulls, empty and long texts, ties, repeats and extra columns."""

import hashlib
import re
import zlib
from collections import defaultdict

import numpy as np
import pytest
import xxhash
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

from joinsampler.llm import chat, common, decontamination, mixing, quality, sharding, simhash, suffix_dedup, topk, url_filter, window_dedup
from joinsampler.llm.bytetext import BASES, find_words, span_hashes
from joinsampler.llm.components import connected
from joinsampler.llm.suffix_array import repeated_starts, suffix_array

SF = "/root/testdata/sf0.001"


def words(rng, n, vocabulary=6):
    return " ".join(rng.choice([f"w{i}" for i in range(vocabulary)], n))


def texts():
    rng = np.random.default_rng(5)
    shared = words(rng, 30, 40)
    out = [None, "", " \t\n", "one", shared, shared, "x " + shared + " y", words(rng, 400, 3), "é ü\u00a0ñ " + shared[:80], "a" * 900, "ab" * 700, words(rng, 3000, 30)]
    return [(i, t) for i, t in enumerate(out)] + [(i + 20, words(rng, int(rng.integers(1, 90)), 4)) for i in range(20)]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(i, t, "en" if i % 3 else None, f"src{i % 5}", len(t or ""), 1, "g") for i, t in texts()]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, dg int, g string").repartition(3).cache()


def empty(docs):
    return docs.filter("1 = 0")


def sha(data):
    return hashlib.sha256(data).hexdigest()


def test_window_dedup(spark, docs):
    rows = docs.unionByName(docs.filter("doc_id = 4")).unionByName(docs.limit(1).withColumns({"doc_id": F.lit(None).cast("long"), "text": F.lit("q " * 50)}))
    got = window_dedup.remove_repeated_windows(rows, 5).collect()
    want = window_dedup.brute_force([*texts(), (-1, "q " * 50)], 5)
    assert len(got) == len(texts()) + 2
    for r in got:
        key = -1 if r["doc_id"] is None else r["doc_id"]
        assert (r["n_words"], r["n_removed"], sha(r["kept_text"].encode())) == want[key], key
        assert r["n_removed"] == sum(b - a for a, b in r["spans"])
    assert window_dedup.remove_repeated_windows(empty(docs)).count() == 0


@settings(max_examples=150, deadline=None)
@given(st.binary(max_size=60).map(lambda b: bytes(x % 3 + 97 for x in b)), st.integers(8, 20))
def test_two_stage_sort(raw, width):
    text = np.frombuffer(raw, np.uint8)
    order, _ = suffix_array(text, max(width, 64))
    assert order.tolist() == sorted(range(len(raw)), key=lambda i: raw[i:])
    may = np.array([i + width <= len(raw) for i in range(len(raw))], bool)
    seen = defaultdict(list)
    for i in np.flatnonzero(may):
        seen[raw[i : i + width]].append(int(i))
    assert repeated_starts(text, may, width).tolist() == sorted(i for v in seen.values() if len(v) > 1 for i in v)


@pytest.mark.parametrize("crowd", [suffix_dedup.CROWD, 1])
def test_suffix_dedup(docs, monkeypatch, crowd):
    monkeypatch.setattr(suffix_dedup, "CROWD", crowd)
    got = suffix_dedup.remove_repeated_bytes(docs.unionByName(docs.filter("doc_id in (6, 9)")), 40).collect()
    want = suffix_dedup.brute_force(texts(), 40)
    assert len(got) == len(texts()) + 2
    for r in got:
        assert (r["n_bytes"], r["n_removed"], len(r["spans"]), sha(bytes(r["kept"]))) == want[r["doc_id"]], r["doc_id"]
    if crowd > 1:
        assert suffix_dedup.remove_repeated_bytes(empty(docs)).count() == 0


@settings(max_examples=100, deadline=None)
@given(st.lists(st.text(alphabet="ab \t\n\r\x0b\x0c\x1cé", max_size=12), max_size=5))
def test_words_of_a_batch(parts):
    raw = [p.encode() for p in parts]
    off = np.cumsum([0, *map(len, raw)])
    buf = np.frombuffer(b"".join(raw), np.uint8)
    s, e, of = find_words(buf, off)
    got = [[] for _ in raw]
    for a, b, d in zip(s, e, of, strict=True):
        got[d].append(bytes(buf[a:b]))
    assert got == [r.split() for r in raw]
    if len(s):
        h = span_hashes(buf, s, e, BASES[0], block=4)
        by = defaultdict(set)
        for a, b, x in zip(s, e, h.tolist(), strict=True):
            by[bytes(buf[a:b])].add(x)
        assert all(len(v) == 1 for v in by.values())
        assert len({next(iter(v)) for v in by.values()}) == len(by)


def plain_fingerprint(text):
    """The fingerprint by its definition, one bit and one shingle at a time."""
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), text or ""))
    k = min(3, len(w))
    hashes = [xxhash.xxh64(" ".join(w[i : i + k]).encode(), seed=42).intdigest() for i in range(len(w) - k + 1)] if w else []
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hashes) > len(hashes))


def test_simhash(docs):
    assert all(simhash.fingerprint(t) == plain_fingerprint(t) for _, t in texts())
    got = {r["doc_id"]: (r["fp"] % 2**64, r["component_id"]) for r in simhash.near_duplicates(docs).collect()}
    fp = {i: simhash.fingerprint(t) for i, t in texts()}
    assert fp[0] == fp[1] == fp[2] == 0
    for i in fp:
        reach, todo = {i}, [i]
        while todo:
            x = todo.pop()
            new = {j for j in fp if j not in reach and (fp[j] ^ fp[x]).bit_count() <= 3}
            reach |= new
            todo += new
        assert got[i] == (fp[i], min(reach))
    kept = simhash.deduplicate(docs.unionByName(docs)).select("doc_id", "dg").collect()
    assert sorted(r["doc_id"] for r in kept) == sorted({c for _, c in got.values()})
    assert simhash.near_duplicates(empty(docs)).count() == 0


@pytest.mark.parametrize("crowd", [3, 60])
def test_links_of_crowded_keys(spark, crowd):
    rng = np.random.default_rng(2)
    xs = set()
    for base in rng.integers(0, 1 << 62, 3).tolist():
        for _ in range(120):
            y = base
            for bit in rng.integers(0, 63, rng.integers(0, 6)).tolist():
                y ^= 1 << bit
            xs.add(y)
    xs = sorted(xs)
    a = np.array(xs, np.uint64)
    root = {x: x for x in xs}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for k, x in enumerate(xs):
        for j in np.flatnonzero(np.bitwise_count(a[k + 1 :] ^ a[k]) <= 3):
            u, v = find(x), find(xs[k + 1 + int(j)])
            root[max(u, v)] = min(u, v)
    links = simhash.near_links(spark.createDataFrame([(x,) for x in xs], "fp long"), crowd)
    got = {r["node"]: r["root"] for r in connected(links).collect()}
    want, have = defaultdict(set), defaultdict(set)
    for x in xs:
        want[find(x)].add(x)
        have[got.get(x, x)].add(x)
    assert sorted(map(sorted, want.values())) == sorted(map(sorted, have.values()))


def test_components_of_a_long_path(spark):
    links = spark.range(200).select(F.col("id").alias("a"), (F.col("id") + 1).alias("b"))
    got = connected(links.filter("a <> 100")).collect()
    assert len({r["root"] for r in got}) == 2
    assert len(got) == 201


def benchmark_words(t):
    return re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))


@pytest.mark.parametrize("limit", [64 << 20, 0])
def test_decontamination(spark, docs, monkeypatch, limit):
    monkeypatch.setattr(common, "BROADCAST_BYTES", limit)
    bench = spark.createDataFrame([(1, "One!"), (2, "W1 w2 W3, w1 w2 w3 w1 w2 w0 w1 w0"), (3, texts()[4][1].upper()), (4, None), (5, "--"), (None, "one"), (3, "one two")], "item_id long, text string")
    low = benchmark_words
    win = defaultdict(set)
    for i, t in [(r["item_id"], r["text"]) for r in bench.collect()]:
        w = low(t)
        n = min(10, len(w))
        if n and i is not None:
            for k in range(len(w) - n + 1):
                win[tuple(w[k : k + n])].add(str(i))
    got = decontamination.decontaminate(docs.unionByName(docs.filter("doc_id = 5")), bench).collect()
    assert len(got) == len(texts()) + 1
    for r in got:
        w = low(dict(texts())[r["doc_id"]])
        hit, items = set(), set()
        for s, own in win.items():
            for k in range(len(w) - len(s) + 1):
                if tuple(w[k : k + len(s)]) == s:
                    hit |= set(range(k, k + len(s)))
                    items |= own
        assert (r["n_words"], r["n_hit"], r["items"], r["contaminated"]) == (len(w), len(hit), sorted(items), bool(hit)), r["doc_id"]
    assert decontamination.decontaminate(docs, bench.filter("1 = 0")).filter("contaminated").count() == 0
    assert decontamination.decontaminate(empty(docs), bench).count() == 0


def test_top_k(spark):
    rng = np.random.default_rng(3)
    rows = [(i, [float(x) for x in rng.integers(-3, 4, 5) * rng.random()], "x") for i in range(300)]
    rows += [(301, None, "x"), (302, [1.0, float("nan"), 0.0, 0.0, 0.0], "x"), (303, [1.0, None, 0.0, 0.0, 0.0], "x"), (304, [2.0, 1.0], "x"), rows[5]]
    rows += [(400 + i, rows[7][1], "x") for i in range(15)]  # ties
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>, strip string")
    got = defaultdict(list)
    for r in topk.top_k(df, F.col("vec_id") % 100 == 0, 10).collect():
        got[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    vec = {i: np.floor(np.array([*v, *[0.0] * (5 - len(v))]) * 1024).astype(int) for i, v, _ in rows if v is not None and i not in (302, 303)}
    assert set(got) == {0, 100, 200, 400}
    for query, found in got.items():
        order = sorted((-int(vec[query] @ v), i) for i, v in vec.items() if i != query)[:10]
        assert sorted(found) == [(k + 1, i, -s) for k, (s, i) in enumerate(order)]
    assert topk.top_k(df.filter("vec_id = 0"), F.col("vec_id") == 0).count() == 0
    assert topk.top_k(df.filter("1 = 0"), F.col("vec_id") == 0).count() == 0


@pytest.mark.parametrize("largest", [1e10, 1e16, 3e38, 1e200])
def test_top_k_of_large_components(spark, monkeypatch, largest):
    monkeypatch.setattr(topk, "STRIP", 16)
    rng = np.random.default_rng(8)
    vec = {i: [float(x) for x in rng.normal(size=3) * largest ** rng.random()] for i in range(120)}
    vec[5] = [largest, -largest, 1.0]
    got = defaultdict(list)
    for r in topk.top_k(spark.createDataFrame([*vec.items()], "vec_id long, embedding array<double>"), F.col("vec_id") % 10 == 0, 4).collect():
        got[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    whole = {i: [int(np.floor(x * 1024)) for x in v] for i, v in vec.items()}
    assert set(got) == set(range(0, 120, 10))
    for query, found in got.items():
        want = sorted((-sum(a * b for a, b in zip(whole[query], v, strict=True)), i) for i, v in whole.items() if i != query)[:4]
        assert sorted(found) == [(k + 1, i, min(max(-s, -(2**63)), 2**63 - 1)) for k, (s, i) in enumerate(want)]


def test_top_k_over_many_strips(spark, monkeypatch):
    monkeypatch.setattr(topk, "STRIP", 32)
    monkeypatch.setattr(topk, "BLOCK", 4)
    rng = np.random.default_rng(9)
    m = rng.normal(size=(1000, 8)) * rng.lognormal(size=(1000, 1))
    whole = np.floor(m * 1024).astype(np.int64)
    got = defaultdict(list)
    for r in topk.top_k(spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(m)], "vec_id long, embedding array<double>"), F.col("vec_id") % 50 == 0, 5).collect():
        got[r["query_id"]].append((r["rank"], r["vec_id"], r["score"]))
    for query in range(0, 1000, 50):
        want = sorted((-int(s), i) for i, s in enumerate(whole @ whole[query]) if i != query)[:5]
        assert sorted(got[query]) == [(k + 1, i, -s) for k, (s, i) in enumerate(want)]


@settings(max_examples=40, deadline=None)
@given(st.lists(st.integers(1, 10**7), min_size=1, max_size=12), st.integers(2, 8))
def test_longest_first_is_balanced(sizes, shards):
    classes = sorted(((s, 1 + s % 900, s * (1 + s % 900)) for s in set(sizes)), reverse=True)
    plan = sharding.plan_shards(classes, shards)
    assert [sum(c) for c in plan] == [n for _, n, _ in classes]
    loads = [sum(c[s] * size for c, (size, _, _) in zip(plan, classes, strict=True)) for s in range(shards)]
    assert max(loads) - min(loads) <= max(s for s, _, _ in classes) + 1


def test_sharding(docs):
    rows = docs.unionByName(docs.filter("doc_id in (0, 4)"))
    got = sharding.shard_documents(rows, 4).collect()
    text = dict(texts())
    assert len(got) == rows.count()
    by, slots = defaultdict(set), defaultdict(list)
    for r in got:
        raw = (text[r["doc_id"]] or "").encode()
        assert (r["size"], r["text_crc32"], r["law"], r["grown_shard"]) == (len(raw) + 1, zlib.crc32(raw), "bytes", None)
        by[text[r["doc_id"]]].add(r["shard"])
        slots[r["shard"]].append(r["slot"])
    assert all(len(s) == 1 for s in by.values())
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert sharding.shard_documents(empty(docs)).count() == 0


def test_url_filter(spark):
    rules = [url_filter.parse_rule(*r) for r in (("block", "com"), ("allow", "b.com/x"), ("block", "a.b.com/x/y"), ("block", "org/"), ("allow", "net/q"))]
    urls = [None, "", "no scheme", "http://B.com", "http://b.com/x?x", "https://a.b.com/x/yz#f", "http://ab.com/x", "x://c.a.b.com/x/y", "http://org/", "http://w.org", "http://net/q/r?s", "http://É.com/p", "http:///x"]
    df = spark.createDataFrame([(i, u, "h") for i, u in enumerate(urls)] + [(4, urls[4], "h")], "page_id long, url string, host string")
    rows = url_filter.filter_urls(df, rules).collect()
    assert len(rows) == len(df.collect())
    for r in rows:
        m = re.match(r"[^/?#]*", (urls[r["page_id"]] or "").partition("://")[2])
        host = re.sub("[A-Z]", lambda x: x[0].lower(), m[0])
        path = re.match(r"[^?#]*", (urls[r["page_id"]] or "").partition("://")[2][m.end() :])[0]
        fit = [x for x in rules if (host == x.host or host.endswith("." + x.host)) and path.startswith(x.path)]
        best = max(fit, key=lambda x: (len(x.text), len(x.host)), default=None)
        assert (r["host"], r["path"], r["rule"], r["verdict"]) == (host, path, best and best.text, best.verdict if best else "allow")


def test_url_sweep_finds_the_longest_of_many_nested_rules(spark, monkeypatch):
    rng = np.random.default_rng(9)
    host = lambda: ".".join(rng.choice(["a", "b", "ab", "a-b", "c"], int(rng.integers(1, 4))))
    path = lambda: "".join(rng.choice(["/", "a", "/a", "/b", "-", "."], int(rng.integers(0, 6))))
    rules = [url_filter.Rule(host(), "/" + path() if rng.random() < 0.8 else "", str(rng.choice(["allow", "block"]))) for _ in range(300)]
    rules += [url_filter.Rule("", "", "block"), url_filter.Rule("c.c", "/a", "allow"), url_filter.Rule("b.c.c", "", "block")]
    urls = [(host(), "/" + path()) for _ in range(600)] + [("b.c.c", "/a"), ("", ""), ("", "/a")]
    df = spark.createDataFrame([(i, f"s://{h}{p}") for i, (h, p) in enumerate(urls)], "page_id long, url string")
    for passes in (200_000, 100):
        monkeypatch.setattr(url_filter, "RULES_PER_PASS", passes)
        got = {r["page_id"]: (r["rule"], r["verdict"]) for r in url_filter.filter_urls(df, rules).collect()}
        for i, (h, p) in enumerate(urls):
            fit = [x for x in rules if (x.host == "" or h == x.host or h.endswith("." + x.host)) and p.startswith(x.path)]
            best = max(fit, key=lambda x: x.size)  # the first of equal ones
            assert got[i] == (best.text, best.verdict), (h, p, passes)


def test_url_rules_in_several_passes(spark, monkeypatch):
    rules = [url_filter.Rule(f"h{i}.com", "/p" * (i % 3), "block") for i in range(7)] + [url_filter.Rule("h3.com", "/p/p/p", "allow")]
    df = spark.createDataFrame([(i, f"http://x.h{i}.com/p/p/p/{i}") for i in range(9)], "page_id long, url string")
    whole = url_filter.filter_urls(df, rules).orderBy("page_id").collect()
    monkeypatch.setattr(url_filter, "RULES_PER_PASS", 3)
    assert url_filter.filter_urls(df, rules).orderBy("page_id").collect() == whole


def test_chat(spark):
    rows = [(1, 0, "system", "be kind"), (1, 1, "ann", "hi"), (1, 2, "bob", None), (1, 3, None, "ho"), (1, 2, "bob", None), (2, 0, "system", "x"), (None, 0, "ann", "é"), (3, None, "ann", ""), (4, 600, "ann", "late"), (4, 1, "bob", "early")]
    df = spark.createDataFrame([(*r, 0) for r in rows], "conv_id long, turn long, role string, text string, part int")
    got = {(r["conv_id"], r["part"], r["speaker"]): r for r in chat.rotate_perspectives(df).collect()}
    assert set(got) == {(1, 0, "ann"), (1, 0, "bob"), (1, 0, "unknown"), (None, 0, "ann"), (3, 0, "ann"), (4, 0, "ann"), (4, 0, "bob")}
    r = got[1, 0, "ann"]
    assert r["rendered"] == "<|system|>\nbe kind<|end|>\n<|assistant|>\nhi<|end|>\n<|user name=bob|>\n<|end|>\n<|user name=unknown|>\nho<|end|>\n"
    assert [r["rendered"][a:b] for a, b in r["mask"]] == ["hi<|end|>\n"]
    assert [got[None, 0, "ann"]["rendered"][a:b] for a, b in got[None, 0, "ann"]["mask"]] == ["é<|end|>\n"]
    assert (r["n_turns"], r["n_own"], r["n_masked_in"]) == (4, 1, len("hi<|end|>\n"))
    assert chat.rotate_perspectives(df.filter("1 = 0")).count() == 0


def test_share_out(spark):
    rows = [("a", "x", 10, 1, 60), ("a", "y", 100, 1, 60), ("a", "z", 100, 2, 60), ("b", "x", 5, 3, 100), ("b", "y", 7, 1, 100), ("c", "x", 50, 1, 10), ("c", "y", 50, 1, 10), ("c", "z", 50, 1, 10)]
    df = spark.createDataFrame(rows, "p string, key string, cap long, w long, budget long")
    got = {(r["p"], r["key"]): r["quota"] for r in mixing.share_out(df, ["p"]).collect()}
    assert got == {("a", "x"): 10, ("a", "y"): 16, ("a", "z"): 34, ("b", "x"): 5, ("b", "y"): 7, ("c", "x"): 4, ("c", "y"): 3, ("c", "z"): 3}


def test_mixing(docs):
    count = {i: len((t or "").encode().split()) for i, t in texts()}
    got = mixing.mix(docs, 50, 2).collect()
    assert sum(r["take_tokens"] for r in got) == sum(count.values()) * 50 // 100
    assert len({(r["doc_id"], r["epoch"]) for r in got}) == len(got)
    for r in got:
        assert 0 < r["take_tokens"] <= r["n_tokens"] == count[r["doc_id"]]
    cut = defaultdict(int)
    for r in got:
        cut[r["domain"], r["lang"], r["source"]] += r["take_tokens"] < r["n_tokens"]
    assert max(cut.values()) <= 1
    assert sorted(map(tuple, ((r["doc_id"], r["epoch"], r["take_tokens"]) for r in mixing.mix(docs.repartition(5), 50, 2).collect()))) == sorted((r["doc_id"], r["epoch"], r["take_tokens"]) for r in got)
    assert mixing.mix(docs, 0).count() == 0
    assert mixing.mix(empty(docs)).count() == 0
    whole = mixing.mix(docs, 100, 1)
    assert whole.count() == sum(1 for n in count.values() if n)


def test_quality_on_held_out_rows(spark):
    from joinsampler.llm.queries import op9_quality

    got = op9_quality(spark, "/root/testdata/sf0.01").join(spark.read.parquet("/root/testdata/sf0.01/labels.parquet"), "doc_id").filter("held_out").collect()
    assert len(got) > 50
    assert sum(r["predicted"] == r["quality"] for r in got) / len(got) > 0.9
    assert all(0 <= r["score"] <= 1 and (r["score"] >= 0.3) == bool(r["predicted"]) for r in got)


def test_quality_edges(spark, docs):
    none = quality.train(docs, spark.createDataFrame([], "doc_id long, quality int, toxic int"))
    out = quality.score_documents(docs, none)
    assert out.count() == len(texts())
    assert {r[0] for r in out.select("quality_score").distinct().collect()} == {0.5}
    labels = spark.createDataFrame([(i, int(i != 9 and i != 10), 0) for i in range(12)] + [(None, 1, 0), (3, None, 0)], "doc_id long, quality int, toxic int")
    assert quality.score_documents(empty(docs), quality.train(docs, labels)).count() == 0


CLASHES = ["rest", "whole", "_id", "_dg", "dg", "h", "row", "last", "cut", "copies", "first", "component_id", "quality_score", "_copy", "start"]


def test_extra_columns_of_any_name(spark, docs):
    """Columns with the names of helpers go through the operators that return rows of documents."""
    rows = docs.select("doc_id", "text", "lang", "source", *(F.concat(F.lit(f"{c}-"), F.col("doc_id").cast("string")).alias(c) for c in CLASHES))
    bench = spark.createDataFrame([(1, texts()[4][1])], "item_id long, text string")
    for out in (mixing.mix(rows, 60, 2), simhash.deduplicate(rows), decontamination.remove_contaminated(rows, bench)):
        got = out.collect()
        assert got
        for r in got:
            assert all(r[c] == f"{c}-{r['doc_id']}" for c in CLASHES)


def test_mixing_of_one_leaf(spark, monkeypatch):
    """Nearly all rows in one leaf, cut in many rounds; repeated rows and one doc_id for many texts."""
    monkeypatch.setattr(mixing, "RANGE", 2)
    rows = [(i, "a b c " * (1 + i % 7), "en", "src1") for i in range(3000)] + [(7, "a b c " * (1 + i), "en", "src1") for i in range(40)] + [(9, "same here", "en", "src1")] * 30 + [(5000, "x", "de", "src2")]
    df = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string").repartition(4)
    for percent in (3, 50, 97):
        got = mixing.mix(df, percent, 2).collect()
        assert sum(r["take_tokens"] for r in got) == sum(len(t.split()) for _, t, _, _ in rows) * percent // 100
        assert sum(r["take_tokens"] < r["n_tokens"] for r in got) <= 2
