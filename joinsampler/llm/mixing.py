"""Mixing: a token budget goes down a domain / language / source tree and picks a seeded prefix of every leaf."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import SPACES, materialize, small, wrapped

LEVELS = ("domain", "lang", "source")
#: Integer weights of the production mix; what is not listed weighs 1.
WEIGHTS = {"domain": {"domain0": 4, "domain1": 3, "domain2": 2}, "lang": {"en": 5, "de": 2, "es": 2}, "source": {}}
#: The partial epoch of a leaf is cut into 2**STEP_BITS hash ranges, the one with the cut again, until it has RANGE documents.
STEP_BITS, RANGE = 6, 200


def source_domain(source: Column) -> Column:
    """The domain of a source: its trailing number modulo 4 (sources without one: 0)."""
    return F.concat(F.lit("domain"), (F.coalesce(F.regexp_extract(source, r"([0-9]{1,9})$", 1).try_cast("int"), F.lit(0)) % 4).cast("string"))


def _weight(level: str, weights: dict[str, dict[str, int]]) -> Column:
    out = F.lit(1)
    for name, w in weights.get(level, {}).items():
        out = F.when(F.col(level) == name, F.lit(int(w))).otherwise(out)
    return out.cast("long")


def share_out(children: DataFrame, parent: list[str]) -> DataFrame:
    """Give every child of a parent its part of ``budget``: columns parent, key, cap, w, budget -> ``quota``.

    Children whose weight asks for more than they have are filled; what they lack goes to their siblings by
    weight. Whole tokens only: remainders go one each to children that still have room, in the order of tokens for
    each unit of weight, then of the key.
    """
    ratio = F.col("cap") / F.col("w")
    order = Window.partitionBy(*parent).orderBy(ratio, "key")
    before, whole = order.rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy(*parent)
    big = lambda c: c.cast("decimal(19,0)")
    c = children.filter("w > 0")
    c = c.withColumns({"_c": F.coalesce(F.sum("cap").over(before), F.lit(0)), "_w": F.coalesce(F.sum("w").over(before), F.lit(0)), "_all": F.sum("w").over(whole)})
    c = c.withColumn("_full", big(F.col("cap")) * big(F.col("_all") - F.col("_w")) <= big(F.col("w")) * big(F.col("budget") - F.col("_c")))
    c = c.withColumns({"_rest": F.col("budget") - F.sum(F.when(F.col("_full"), F.col("cap")).otherwise(0)).over(whole), "_open": F.sum(F.when(F.col("_full"), 0).otherwise(F.col("w"))).over(whole)})
    c = c.withColumn("quota", F.expr("case when _full then cap else cast((cast(w as decimal(19,0)) * cast(_rest as decimal(19,0))) div cast(_open as decimal(19,0)) as bigint) end"))
    c = c.withColumn("_left", F.col("_rest") - F.sum(F.when(F.col("_full"), 0).otherwise(F.col("quota"))).over(whole))
    place = F.sum(F.when(F.col("_full"), 0).otherwise(1)).over(order.rowsBetween(Window.unboundedPreceding, Window.currentRow))
    return c.withColumn("quota", F.col("quota") + F.when(~F.col("_full") & (place <= F.col("_left")), 1).otherwise(0)).drop("_c", "_w", "_all", "_full", "_rest", "_open", "_left")


def leaf_quotas(leaves: DataFrame, budget_percent: int, max_epochs: int, weights: dict[str, dict[str, int]]) -> DataFrame:
    """Quotas of the leaves (domain, lang, source, tokens): from the root down, so that siblings come before ancestors."""
    caps = leaves.withColumn("cap", F.col("tokens") * max_epochs)
    nodes = leaves.agg(F.expr(f"cast(sum(tokens) * {int(budget_percent)} div 100 as bigint)").alias("budget"))
    parent: list[str] = []
    for level in LEVELS:
        children = caps.groupBy(*parent, level).agg(F.sum("cap").alias("cap")).withColumns({"w": _weight(level, weights), "key": F.col(level)})
        children = children.join(nodes, parent) if parent else children.join(F.broadcast(nodes), F.lit(True))
        parent = [*parent, level]
        nodes = share_out(children.withColumn("_root", F.lit(0)), parent[:-1] or ["_root"]).select(*parent, F.col("quota").alias("budget"))
    return nodes.withColumnRenamed("budget", "quota")


def _seeded(seed: int, epoch: Column) -> Column:
    """60 random bits of a document in an epoch, the same in any SQL engine."""
    words = F.concat_ws("|", F.lit(str(seed)), epoch.cast("string"), F.coalesce(F.col("doc_id").cast("string"), F.lit("")))
    return F.conv(F.substring(F.md5(words), 1, 15), 16, 10).cast("long")


def _tokens(text: Column) -> Column:
    return F.size(F.array_remove(F.split(F.coalesce(text, F.lit("")), SPACES), "")).cast("long")


def _cuts(facts: DataFrame, plan: DataFrame, order: Column, side: Callable[[DataFrame], DataFrame]) -> tuple[DataFrame, int]:
    """(leaf, cut, base), bits: the range of the leading bits of ``order`` in which each leaf's quota ends, and the tokens before it.

    Ranges are cut into 64 parts again and again, until the documents of one can be sorted anywhere: each round
    sums the tokens of the parts of one range of every leaf, in one array for each leaf.
    """
    cuts, bits = plan.filter("rest > 0").select(*LEVELS, "whole", "rest", F.lit(0).cast("long").alias("cut"), F.lit(0).cast("long").alias("base")), 0
    while True:
        inside = facts.join(side(cuts), list(LEVELS)).withColumn("h", order).filter(F.shiftright("h", 60 - bits) == F.col("cut"))
        sums = inside.groupBy(*LEVELS, "whole", "rest", "cut", "base", F.shiftright("h", 60 - bits - STEP_BITS).alias("part")).agg(F.sum("n_tokens").alias("t"), F.count(F.lit(1)).alias("n"))
        parts = sums.groupBy(*LEVELS, "whole", "rest", "cut", "base").agg(F.array_sort(F.collect_list(F.struct("part", "t", "n"))).alias("parts"))
        find = "aggregate(parts, struct(base as base, cast(null as bigint) as part, 0L as n), (a, x) -> if(a.part is not null, a, if(a.base + x.t >= rest, struct(a.base as base, x.part as part, x.n as n), struct(a.base + x.t as base, cast(null as bigint) as part, 0L as n))))"
        bits += STEP_BITS
        cuts = materialize(parts.withColumn("at", F.expr(find)).select(*LEVELS, "whole", "rest", F.col("at.part").alias("cut"), F.col("at.base").alias("base"), F.col("at.n").alias("n")), "mix-cut")
        most = cuts.agg(F.max("n")).first()[0] or 0
        cuts = cuts.drop("n")
        if most <= RANGE or bits + STEP_BITS > 60:
            return cuts, bits


def mix(docs: DataFrame, budget_percent: int = 50, max_epochs: int = 2, seed: int = 7, weights: dict[str, dict[str, int]] = WEIGHTS) -> DataFrame:
    """The rows of ``docs`` that the mix takes, once an epoch, with ``epoch``, ``n_tokens`` and ``take_tokens``.

    Tokens are words between ASCII white space. A leaf gives whole epochs first, then the documents of its next
    epoch in seeded order until its quota is met; of the last one only ``take_tokens`` count. Null language or
    source is the leaf ``unknown``; null, empty or blank texts hold no token and are never taken. Repeated rows
    count as often as they occur. An empty table or a zero budget takes nothing. All columns of ``docs`` are
    kept, but those named ``domain``, ``epoch``, ``n_tokens`` and ``take_tokens`` are replaced.

    Texts are split twice, to count tokens and to hand out whole epochs; only those of the few documents in the
    range where a leaf's quota ends are shuffled. Equal (doc_id, text) rows are put in order as one.
    """
    docs = docs.drop("domain", "epoch", "n_tokens", "take_tokens")
    source = F.coalesce(F.col("source").cast("string"), F.lit("unknown"))
    keys = {"doc_id": F.col("doc_id"), "domain": source_domain(source), "lang": F.coalesce(F.col("lang").cast("string"), F.lit("unknown")), "source": source}
    digest = F.md5(F.coalesce(F.col("text"), F.lit("")))
    facts = wrapped(docs, **keys, dg=digest, n_tokens=_tokens(F.col("text"))).drop("row").filter("n_tokens > 0")
    facts = materialize(facts, "mix-facts")
    leaves = facts.groupBy(*LEVELS).agg(F.sum("n_tokens").alias("tokens"))
    plan = leaf_quotas(leaves, budget_percent, max_epochs, weights).join(leaves, list(LEVELS))
    plan = plan.select(*LEVELS, F.expr("quota div tokens").cast("int").alias("whole"), (F.col("quota") % F.col("tokens")).alias("rest"))
    plan = materialize(plan, "mix-plan")
    light = small(plan, F.lit(64) + F.octet_length("domain") + F.octet_length("lang") + F.octet_length("source"))
    side = lambda p: F.broadcast(p) if light else p

    order = _seeded(seed, F.col("whole"))
    cuts, bits = _cuts(facts, plan, order, side)
    rest = plan.join(cuts.select(*LEVELS, "cut", "base"), list(LEVELS), "left")
    rest = materialize(rest, "mix-rest")

    # the documents of the range with the cut, in order; equal rows are one with a count
    edge = facts.join(side(rest.filter("cut is not null")), list(LEVELS)).withColumn("h", order).filter(F.shiftright("h", 60 - bits) == F.col("cut"))
    edge = edge.groupBy(*LEVELS, "h", "doc_id", "dg", "n_tokens", "whole", "rest", "base").agg(F.count(F.lit(1)).alias("copies"))
    run = Window.partitionBy(*LEVELS).orderBy("h", "doc_id", "dg").rowsBetween(Window.unboundedPreceding, -1)
    edge = edge.withColumn("before", F.col("base") + F.coalesce(F.sum(F.col("n_tokens") * F.col("copies")).over(run), F.lit(0))).filter("before < rest")
    edge = materialize(edge, "mix-edge")

    outs = ["domain", "epoch", "n_tokens", "take_tokens"]
    leaf = list(LEVELS)
    full = wrapped(docs, **keys, n_tokens=_tokens(F.col("text"))).filter("n_tokens > 0").join(side(rest), leaf)
    full = full.withColumn("last", F.col("whole") - F.when(F.shiftright(order, 60 - bits) < F.col("cut"), 0).otherwise(1)).filter("last >= 0")
    full = full.withColumn("epoch", F.explode(F.sequence(F.lit(0), F.col("last")))).withColumn("take_tokens", F.col("n_tokens"))

    near = wrapped(docs, **keys, dg=digest).join(side(rest.filter("cut is not null").select(*leaf, "whole", "cut")), leaf)
    near = near.filter(F.shiftright(order, 60 - bits) == F.col("cut")).drop("whole", "cut").alias("x")
    same = [F.col(f"x.{c}") == F.col(f"e.{c}") for c in (*leaf, "dg")] + [F.col("x.doc_id").eqNullSafe(F.col("e.doc_id"))]
    near = near.join(edge.alias("e"), same).select("x.*", *(F.col(f"e.{c}") for c in ("n_tokens", "whole", "rest", "before")))
    copy = F.row_number().over(Window.partitionBy(*leaf, "doc_id", "dg").orderBy(F.lit(0))) - 1
    near = near.withColumn("before", F.col("before") + F.col("n_tokens") * copy).filter("before < rest")
    near = near.withColumns({"epoch": F.col("whole"), "take_tokens": F.least(F.col("n_tokens"), F.col("rest") - F.col("before"))})
    return full.select("row.*", *outs).unionByName(near.select("row.*", *outs))
