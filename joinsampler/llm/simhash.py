"""SimHash near-duplicates: balls of half the radius around views of the fingerprints meet in the middle."""

from __future__ import annotations

from collections.abc import Callable, Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, document_key, id_out, keyed, materialize, tidy, wrapped
from .components import connected

SHINGLE = 3
RADIUS = 3
#: Fingerprints with the same bits in a view, from which on the keys around these are linked through hubs.
CROWD = 60
#: Bits of the two lower blocks of a fingerprint (the third has the rest); where a key has the number of its view.
BLOCK, VIEW = 21, 44


def fingerprint(text: str | None, shingle: int = SHINGLE) -> int:
    """64-bit SimHash of the word shingles, repeats included: a bit is set if over half of the hashes have it.

    No words: zero; fewer words than a shingle: the hash of all of them.
    """
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    joined = b" ".join(words)
    ends = np.cumsum([len(w) + 1 for w in words])
    starts = [0, *(ends[:-1]).tolist()]
    k = min(shingle, len(words))
    stops = (ends[k - 1 :] - 1).tolist()
    digest = xxhash.xxh64_intdigest
    hashes = np.array([digest(joined[s:e], 42) for s, e in zip(starts, stops, strict=False)], "<u8")
    ones = np.zeros(64, np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.uint32)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, dg, fp (as a signed long) of every row."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.array([fingerprint(t.as_py(), shingle) for t in batch.column(2)], np.uint64).view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(fps)], ["doc_id", "dg", "fp"])

    return keyed(docs).mapInArrow(run, "doc_id long, dg long, fp long")


def _views() -> list[tuple[str, str, int, int]]:
    """(kept bits, left-out bits, width of both) of a fingerprint for each of the three blocks that can be left out."""
    low = (1 << BLOCK) - 1
    a, b, c = f"(fp & {low}L)", f"(shiftrightunsigned(fp, {BLOCK}) & {low}L)", f"shiftrightunsigned(fp, {2 * BLOCK})"
    top = 64 - 2 * BLOCK
    return [(f"({a} | shiftleft({b}, {BLOCK}))", c, 2 * BLOCK, top), (f"({a} | shiftleft({c}, {BLOCK}))", b, BLOCK + top, BLOCK), (f"shiftrightunsigned(fp, {BLOCK})", a, BLOCK + top, BLOCK)]


def _ball(center: str, width: int) -> str:
    return f"transform(sequence(-1, {width - 1}), b -> {center} ^ if(b < 0, 0L, shiftleft(1L, b)))"


def _keys(nodes: DataFrame) -> DataFrame:
    """key, fp: the three views of every fingerprint and all their variants within half the radius (one bit)."""
    sides = [nodes.selectExpr("fp", f"explode({_ball(f'({i << VIEW}L + {kept})', width)}) as key") for i, (kept, _, width, _) in enumerate(_views())]
    return reduce(DataFrame.unionByName, sides).select("key", "fp")


def _close(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Links within runs of one key of sorted (key, fp) rows; runs may go on in the next batch."""
    none = np.zeros(0, np.int64)
    open_k, open_f = none, none

    def links(k: np.ndarray, f: np.ndarray) -> pa.RecordBatch:
        a, b = [none], [none]
        if len(k):
            first = np.concatenate([[0], np.flatnonzero(k[1:] != k[:-1]) + 1])
            size = np.diff(np.append(first, len(k)))
            few = np.repeat((size > 1) & (size <= 8), size)
            kk, ff = k[few], f[few]
            for lag in range(1, min(8, len(kk))):
                near = (kk[lag:] == kk[:-lag]) & (np.bitwise_count((ff[lag:] ^ ff[:-lag]).view(np.uint64)) <= RADIUS)
                a.append(ff[:-lag][near])
                b.append(ff[lag:][near])
            for s, n in zip(first[size > 8], size[size > 8], strict=True):  # a spanning forest instead of pairs
                rest = np.unique(f[s : s + n])
                while len(rest):
                    edge, rest = [rest[0]], rest[1:]
                    while edge and len(rest):
                        x = edge.pop()
                        near = np.bitwise_count((rest ^ x).view(np.uint64)) <= RADIUS
                        if near.any():
                            b.append(rest[near])
                            a.append(np.full(len(b[-1]), x))
                            edge.extend(rest[near])
                            rest = rest[~near]
        x, y = np.concatenate(a), np.concatenate(b)
        keep = x != y
        return pa.RecordBatch.from_arrays([pa.array(x[keep]), pa.array(y[keep])], ["a", "b"])

    for batch in batches:
        k = np.concatenate([open_k, batch.column(0).to_numpy()])
        f = np.concatenate([open_f, batch.column(1).to_numpy()])
        cut = int(np.searchsorted(k, k[-1])) if len(k) else 0
        open_k, open_f = k[cut:], f[cut:]
        yield links(k[:cut], f[:cut])
    yield links(open_k, open_f)


def _hub_links(rows: DataFrame) -> DataFrame:
    """Links around crowded keys, linear in their rows: variants of the block that is left out are hubs.

    At a hub, fingerprints whose kept bits are the key come from up to 2 changed bits, those that differ from it
    in one bit from up to 1. All that a hub joins differ in at most ``RADIUS`` bits, one by one or through its
    centre.
    """
    links = []
    for i, (kept, other, _, width) in enumerate(_views()):
        own = rows.filter(f"shiftright(key, {VIEW}) = {i}").selectExpr("key", "fp", f"{i << VIEW}L + {kept} = key as bare", f"{other} as other")
        ones = f"transform(sequence(0, {width - 1}), i -> struct(1 as d, other ^ shiftleft(1L, i) as v))"
        twos = f"flatten(transform(sequence(1, {width - 1}), i -> transform(sequence(0, i - 1), j -> struct(2 as d, other ^ shiftleft(1L, i) ^ shiftleft(1L, j) as v))))"
        at = own.selectExpr("key", "fp", "bare", f"explode(concat(array(struct(0 as d, other as v)), {ones}, if(bare, {twos}, array()))) as h").selectExpr("key", "h.v as v", "h.d as d", "bare", "fp")
        hubs = at.groupBy("key", "v").agg(F.min(F.when(F.col("bare") & (F.col("d") <= 1), F.col("fp"))).alias("centre"), F.min(F.when(~F.col("bare") & (F.col("d") == 0), F.col("fp"))).alias("side"), F.count(F.lit(1)).alias("n"))
        hubs = hubs.filter("n > 1 and (centre is not null or side is not null)").select("key", "v", "centre", "side")
        met = at.join(hubs, ["key", "v"])
        links.append(met.filter("centre is not null or bare or d = 0").select(F.coalesce("centre", "side").alias("a"), F.col("fp").alias("b")).filter("a <> b").distinct())
    return reduce(DataFrame.unionByName, links)


def near_links(nodes: DataFrame, crowd: int = CROWD) -> DataFrame:
    """a, b: links among distinct fingerprints that connect exactly what differs in at most three bits.

    A radius of 3 has no whole half, and balls of 1 and 2 bits around 64 need 65 and 2,081 variants. So each
    fingerprint has three views, one without each of its three blocks: of 3 differing bits at most 2 are in the
    view that leaves out a block with one of them, and there the balls of half that radius, one bit, meet. That
    makes 131 variants of 42 or 43 bits, sparse up to billions of fingerprints. Every link is verified on all bits.
    """
    keys = _keys(nodes)
    bare = reduce(DataFrame.unionByName, [nodes.selectExpr(f"{i << VIEW}L + {kept} as h", f"{width} as width") for i, (kept, _, width, _) in enumerate(_views())])
    crowded = bare.groupBy("h").agg(F.count(F.lit(1)).alias("n"), F.max("width").alias("width")).filter(F.col("n") > crowd)
    crowded = materialize(crowded.selectExpr("explode(transform(sequence(-1, width - 1), b -> h ^ if(b < 0, 0L, shiftleft(1L, b)))) as key").distinct(), "simhash-crowded")
    busy = not crowded.isEmpty()
    calm = keys.join(crowded, "key", "left_anti") if busy else keys
    links = calm.repartition("key").sortWithinPartitions("key", "fp").mapInArrow(_close, "a long, b long")
    if busy:
        links = links.unionByName(_hub_links(keys.join(crowded, "key", "left_semi")))
    return links.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def near_duplicates(docs: DataFrame, shingle: int = SHINGLE) -> DataFrame:
    """doc_id, dg, fp, component_id (the smallest doc_id of the component), component_dg for every row of ``docs``.

    Documents link if their fingerprints differ in at most three bits. Null, empty and blank texts have
    fingerprint zero and link like any other. A null doc_id comes before all others. Repeated rows keep a row
    each. An empty table gives an empty result; other columns are not read. Copies never become pairs: links
    are among distinct fingerprints.
    """
    fps = materialize(fingerprints(docs, shingle), "simhash-fp")
    firsts = fps.groupBy("fp").agg(F.min(F.struct("doc_id", "dg")).alias("first"))
    links = materialize(near_links(fps.select("fp").distinct()), "simhash-links")
    roots = connected(links)
    mapped = firsts.join(roots.withColumnRenamed("node", "fp"), "fp", "left").withColumn("root", F.coalesce("root", "fp"))
    mapped = materialize(mapped, "simhash-classes")
    discard(links)
    least = mapped.groupBy("root").agg(F.min("first").alias("least"))
    classes = mapped.join(least, "root").select("fp", F.col("least.doc_id").alias("component_id"), F.col("least.dg").alias("component_dg"))
    return fps.join(classes, "fp").select("doc_id", "dg", "fp", "component_id", "component_dg")


def also_linked(docs: DataFrame, more: Callable[[DataFrame], DataFrame], shingle: int = SHINGLE) -> DataFrame:
    """doc_id, dg, component_id, component_dg as of :func:`near_duplicates`, where documents that ``more`` puts in one component link too.

    A document joins its component of either kind, so that a chain over links of both kinds is one component. Only
    documents that are first in one kind of component and not in the other become links.
    """
    keys = ["doc_id", "dg"]
    near = near_duplicates(docs, shingle).groupBy(*keys).agg(F.min(F.struct("component_id", "component_dg")).alias("a"))
    near = materialize(near, "simhash-near")
    tidy(near)
    other = more(docs).select(*keys, F.struct("component_id", "component_dg").alias("b"))
    both = materialize(other.join(near, keys), "simhash-both")
    links = materialize(both.filter("a <> b").select("a", "b").distinct(), "simhash-bridges")
    roots = connected(links)
    least = roots.groupBy("root").agg(F.min("node").alias("first"))
    firsts = materialize(roots.join(least, "root").select(F.col("node").alias("a"), "first"), "simhash-firsts")
    discard(near)
    discard(links)
    tidy(both)
    found = both.join(firsts, "a", "left").withColumn("first", F.coalesce("first", "a"))
    return found.select(*keys, F.col("first.component_id").alias("component_id"), F.col("first.component_dg").alias("component_dg"))


def hex_digits(column: str = "fp"):
    return F.lower(F.lpad(F.hex(column), 16, "0"))


def deduplicate(docs: DataFrame, find: Callable[[DataFrame], DataFrame] = near_duplicates) -> DataFrame:
    """The rows of ``docs`` that are the first document of their component; of repeated rows one stays.

    ``find`` gives doc_id and dg of every row and of its component's first document. All columns of ``docs`` are kept.
    """
    found = materialize(find(docs).select("doc_id", "dg", "component_id", "component_dg"), "simhash-found")
    first = found.filter("doc_id = component_id and dg = component_dg").select("doc_id", "dg").distinct()
    out = wrapped(docs, **document_key()).join(first, ["doc_id", "dg"], "left_semi")
    repeated = found.groupBy("doc_id", "dg").count().filter("count > 1").limit(1).count()
    return (out.dropDuplicates(["doc_id", "dg"]) if repeated else out).select("row.*")


__all__ = ["also_linked", "deduplicate", "fingerprint", "fingerprints", "hex_digits", "id_out", "near_duplicates", "near_links"]
