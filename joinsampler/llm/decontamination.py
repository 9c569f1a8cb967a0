"""Benchmark decontamination: a prefix-filtered join of document words with windows of benchmark items."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import document_key, id_out, keyed, materialize, small, wrapped

#: Fixed value: everything between words, before A-Z are lower-cased.
GAP = r"[\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
WINDOW = 10
SHINGLE = 3


def ascii_lower(text: Column) -> Column:
    return F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def words(text: Column) -> Column:
    """Words in their own case; null: none."""
    return F.array_remove(F.split(F.coalesce(text, F.lit("")), GAP), "")


def item_windows(benchmark: DataFrame, window: int) -> DataFrame:
    """n, w (the words joined), items (sorted ids as text): the distinct windows of all items."""
    w = benchmark.select(F.col("item_id").cast("string").alias("item"), words(ascii_lower(F.col("text"))).alias("ws")).filter(F.size("ws") > 0)
    w = w.withColumn("n", F.least(F.size("ws"), F.lit(window)))
    w = w.withColumn("at", F.explode(F.sequence(F.lit(1), F.size("ws") - F.col("n") + 1))).select("item", "n", F.concat_ws(" ", F.slice("ws", F.col("at"), F.col("n"))).alias("w"))
    return w.filter("item is not null").groupBy("n", "w").agg(F.array_sort(F.collect_set("item")).alias("items"))


def _shingle(at: Column, k: int) -> Column:
    """Hash of k words of ``ws`` from 0-based ``at``; null where there are fewer.

    lower() merges at least what ASCII lower-casing does; texts are compared later.
    """
    whole = (at >= 0) & (at + k <= F.size("ws"))
    return F.when(whole, F.xxhash64(F.lit(k), *[F.lower(F.get(F.col("ws"), at + j)) for j in range(k)]))


def _occurrences(docs: DataFrame, lengths: list[int]) -> DataFrame:
    """doc_id, dg, ws, at, s: a row for every run of words of those lengths, and one of place -1 for each document."""
    rows = docs.select("doc_id", "dg", words(F.col("text")).alias("ws"))
    rows = rows.select("doc_id", "dg", "ws", F.explode(F.sequence(F.lit(-1), F.size("ws") - 1)).alias("at"))
    if len(lengths) == 1:
        return rows.withColumn("s", _shingle(F.col("at"), lengths[0]))
    none = F.array(F.lit(None).cast("long"))
    return rows.withColumn("s", F.explode(F.when(F.col("at") < 0, none).otherwise(F.array(*(_shingle(F.col("at"), k) for k in lengths)))))


def _prefixes(docs: DataFrame, windows: DataFrame, lengths: list[int], light: bool) -> DataFrame:
    """w, n, items, off, s: every window with its shingle that is rarest in the corpus and that shingle's place."""
    places = None
    for k in lengths:
        own = windows.filter(F.least("n", F.lit(SHINGLE)) == k).withColumn("ws", F.split("w", " "))
        own = own.withColumn("off", F.explode(F.sequence(F.lit(0), F.col("n") - k))).withColumn("s", _shingle(F.col("off"), k)).drop("ws")
        places = own if places is None else places.unionByName(own)
    asked, seen = places.select("s").distinct(), _occurrences(docs, lengths).filter("s is not null").select("s")
    if light:
        counts = seen.join(F.broadcast(asked), "s", "left_semi").groupBy("s").agg(F.count(F.lit(1)).alias("f"))
    else:  # counts are shuffled, not occurrences
        counts = seen.groupBy("s").agg(F.count(F.lit(1)).alias("f")).join(asked, "s", "left_semi")
    rare = Window.partitionBy("w").orderBy(F.coalesce("f", F.lit(0)), "s", "off")
    return materialize(places.join(counts, "s", "left").withColumn("r", F.row_number().over(rare)).filter("r = 1").drop("r", "f"), "bench-prefix")


def find_hits(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, dg, copies, n_words, spans (sorted [start, end) of word numbers), items (sorted ids as text) of every document.

    Each window is looked up by its rarest shingle in the corpus: since a window must occur whole, that prefix of
    one shingle is necessary. The shingle's place gives the only possible start; length and start are bounded by
    the document's, and the words are compared in the end. Texts are split twice, once to count shingles and once
    to look them up. Windows of more than ``BROADCAST_BYTES`` are joined by shuffle: then places of shingles
    travel, and the words only of documents in which a window may start.
    """
    windows = materialize(item_windows(benchmark, window), "bench-windows")
    lengths = sorted({min(SHINGLE, r["n"]) for r in windows.select("n").distinct().collect()}) or [SHINGLE]
    light = small(windows, F.octet_length("w") + F.col("n") * 16 + F.octet_length(F.concat_ws(",", "items")) + 64)
    prefix = _prefixes(docs, windows, lengths, light)
    occurrences = _occurrences(docs, lengths)
    start, n_words = F.col("at") - F.col("off"), F.size("ws")
    same = ascii_lower(F.concat_ws(" ", F.slice("ws", F.col("start") + 1, F.col("n")))) == F.col("w")
    fits = (F.col("start") >= 0) & (F.col("start") + F.col("n") <= F.col("n_words"))
    if light:
        met = occurrences.join(F.broadcast(prefix), "s", "left").withColumns({"start": start, "n_words": n_words})
        met = met.filter((F.col("at") < 0) | (fits & same))
    else:
        every = docs.select("doc_id", "dg", F.size(words(F.col("text"))).alias("n_words")).withColumn("at", F.lit(-1))
        may = occurrences.select("doc_id", "dg", "at", "s", n_words.alias("n_words")).join(prefix, "s").withColumn("start", start).filter(fits)
        texts = docs.join(may.select("doc_id", "dg").distinct(), ["doc_id", "dg"]).dropDuplicates(["doc_id", "dg"]).select("doc_id", "dg", words(F.col("text")).alias("ws"))
        met = every.unionByName(may.join(texts, ["doc_id", "dg"]).filter(same).drop("ws", "s"), allowMissingColumns=True)
    hit = lambda c: F.when(F.col("at") >= 0, c)
    found = met.groupBy("doc_id", "dg").agg(
        F.count(F.when(F.col("at") < 0, 1)).alias("copies"),
        F.max("n_words").cast("long").alias("n_words"),
        F.array_sort(F.collect_set(hit(F.struct("start", (F.col("start") + F.col("n")).alias("end"))))).alias("spans"),
        F.array_sort(F.array_distinct(F.flatten(F.collect_set(hit(F.col("items")))))).alias("items"),
    )
    return found


def covered(spans: Column) -> Column:
    """Words in the union of sorted [start, end) spans."""
    zero = F.struct(F.lit(0).alias("upto"), F.lit(0).alias("n"))
    step = lambda acc, s: F.struct(F.greatest(acc["upto"], s["end"]).alias("upto"), (acc["n"] + F.greatest(F.lit(0), s["end"] - F.greatest(acc["upto"], s["start"]))).alias("n"))
    return F.aggregate(spans, zero, step)["n"]


def decontaminate(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_hit, n_items, items (sorted ids as text), spans, contaminated for every document.

    Null and empty texts have no words and no hit; items without words hit nothing, items with a null id are
    left out. A document is (doc_id, text): repeated rows get the same result each. Other columns are not read.
    An empty benchmark leaves every document clean; an empty table gives an empty result.
    """
    found = find_hits(keyed(docs), benchmark, window).withColumn("_copy", F.explode(F.sequence(F.lit(1), F.col("copies").cast("int"))))
    return found.select(
        id_out().alias("doc_id"),
        "n_words",
        covered(F.col("spans")).cast("long").alias("n_hit"),
        F.size("items").cast("long").alias("n_items"),
        "items",
        F.when(F.size("spans") > 0, F.col("spans")).alias("spans"),
        (F.size("spans") > 0).alias("contaminated"),
    )


def remove_contaminated(docs: DataFrame, benchmark: DataFrame, window: int = WINDOW) -> DataFrame:
    """The rows of ``docs`` in whose text no window of an item occurs, with all their columns."""
    hits = materialize(find_hits(keyed(docs), benchmark, window).filter(F.size("spans") > 0).select("doc_id", "dg"), "bench-hits")
    return wrapped(docs, **document_key()).join(hits, ["doc_id", "dg"], "left_anti").select("row.*")
