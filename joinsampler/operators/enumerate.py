"""Random permutations of a selected join: sample the first half, report the rest, emit at an even pace."""

from __future__ import annotations

import math
from collections import deque
from collections.abc import Callable, Iterator
from functools import reduce

from pyspark.sql import DataFrame, Row, SparkSession
from pyspark.sql import functions as F

from ..functions.rng import BITS, random60
from ..functions.scratch import materialize
from .dnf import DnfSampler
from .index import PatternIndex, conj_size
from .primitives import rank_by_number
from .sample import sample_conj


def report(index: PatternIndex, request: DataFrame) -> DataFrame:
    """op_id, attributes: every result of the requests (op_id, z...), top-down over live tuples only.

    Requests meet the root of each component first, then every child by what it shares with its parent. Live
    tuples always find a match below, so that no intermediate result exceeds the output.
    """
    out = request.select("op_id", *(F.col(a).alias(f"_z_{a}") for a in index.z))
    for i, c in enumerate(index.parts):
        seen: set[str] = set()
        for n in c.plan.preorder:
            df = c.nodes[n.edge].select(*(F.col(a).alias(f"_n_{a}") for a in n.attrs))
            met = [F.col(f"_z_{a}") == F.col(f"_n_{a}") for a in c.plan.z] if n.parent is None else [F.col(f"_v{i}_{a}") == F.col(f"_n_{a}") for a in n.shared]
            out = out.join(df, met) if met else out.crossJoin(df)
            new = [a for a in n.attrs if a not in seen]
            out = out.withColumns({f"_v{i}_{a}": F.col(f"_n_{a}") for a in new}).drop(*(f"_n_{a}" for a in n.attrs))
            seen |= set(new)
    pick = {a: next(i for i, c in enumerate(index.parts) if any(a in n.attrs for n in c.plan.preorder)) for a in index.attrs}
    return out.select("op_id", *(F.col(f"_v{i}_{a}").alias(a) for a, i in pick.items()))


def _first_half(size: int, attrs: list[str], draw: Callable[[int], DataFrame], rounds: int) -> DataFrame:
    """ord, phase, attributes, draw_no: the first half of a permutation, in the order of first draws (number ``draw_no``).

    ``draw(n)`` gives n uniform draws (draw, attributes); a prefix of more is the same draws.
    """
    half = size // 2
    draws = int(0.75 * size + 4 * math.sqrt(size)) + 16
    for _ in range(rounds):
        seen = materialize(draw(draws).groupBy(*attrs).agg(F.min("draw").alias("draw_no")), "seen")
        if seen.count() >= half:
            return rank_by_number(seen, "draw_no", [], 100_000, "ord").filter(F.col("ord") < half).select("ord", F.lit(1).alias("phase"), *attrs, "draw_no")
        draws *= 2
    raise RuntimeError("too many rounds")


def _second_half(everything: DataFrame, first: DataFrame, size: int, attrs: list[str], seed: int) -> DataFrame:
    """ord, phase, attributes: what ``first`` lacks, in the order of a keyed hash."""
    same = reduce(lambda a, b: a & b, [F.col(f"x.{a}").eqNullSafe(F.col(f"f.{a}")) for a in attrs])
    rest = everything.alias("x").join(first.alias("f"), same, "left_anti").withColumn("_h", random60(seed, *(F.col(a) for a in attrs), "permute"))
    rest = rank_by_number(rest, "_h", attrs, max(1, (1 << BITS) // max(1, size // 20_000 + 1)), "_o")
    return rest.select((F.col("_o") + size // 2).alias("ord"), F.lit(3).alias("phase"), *attrs)


def _permuted(everything: DataFrame, size: int, attrs: list[str], draw: Callable[[int], DataFrame], seed: int, rounds: int) -> DataFrame:
    """ord, phase, attributes of a whole permutation."""
    if size < 2:
        return everything.select(F.lit(0).cast("long").alias("ord"), F.lit(3).alias("phase"), *attrs)
    first = _first_half(size, attrs, draw, rounds).drop("draw_no")
    return first.unionByName(_second_half(everything, first, size, attrs, seed))


def enumerate_conj(index: PatternIndex, request: DataFrame, seed: int, rounds: int = 20) -> DataFrame:
    """ord (from 0), phase, attributes: all results of one request in uniformly random order; empty if it has none.

    Phase 1 draws until half of the results (rounded down) have been seen, in the order of their first draws;
    phase 3 holds the rest in an order by keyed hash.
    """
    size = int(conj_size(index, request).first()["total"])
    draw = lambda n: sample_conj(index, request.withColumn("k", F.lit(n).cast("long")), seed, nil_rows=False)
    return _permuted(report(index, request).drop("op_id"), size, index.attrs, draw, seed, rounds)


def report_dnf(sampler: DnfSampler, spark: SparkSession) -> DataFrame:
    """op_id, attributes: every result of the disjunctions, once for each operation."""
    r = sampler.requests(spark)
    parts = [report(sampler.indexes[p], r.filter(F.col("pattern_id") == i).select("op_id", *sorted(p))) for i, p in enumerate(sampler.patterns)]
    return reduce(DataFrame.unionByName, parts).distinct()


def enumerate_dnf(sampler: DnfSampler, spark: SparkSession, seed: int, rounds: int = 20) -> DataFrame:
    """ord, phase, attributes: all results of one disjunction in uniformly random order.

    The size of a union has no lookup, so the results are reported first and counted.
    """
    if len(sampler.ops) != 1:
        raise ValueError("one operation at a time")
    everything = materialize(report_dnf(sampler, spark).drop("op_id"), "union")
    draw = lambda n: sampler.sample(spark, n, seed).filter("not is_nil")
    return _permuted(everything, everything.count(), sorted(sampler.inst.graph.attrs), draw, seed, rounds)


def schedule(size: int, lam_rep: int, lam_sam: int) -> dict[str, int]:
    """What paced emission does for a set of ``size``: alpha, first half, released meanwhile, left in the queue."""
    alpha, half = 1 + -(-lam_rep // lam_sam), size // 2
    return {"alpha": alpha, "half": half, "released": half // alpha, "queued": half - half // alpha}


def schedule_table(sizes: DataFrame, paces: list[tuple[int, int]]) -> DataFrame:
    """The schedule of every size (a column ``size``) at every pace (lam_rep, lam_sam)."""
    of = F.udf(lambda n: [(r, s, *schedule(n, r, s).values()) for r, s in paces], "array<struct<lam_rep:bigint,lam_sam:bigint,alpha:bigint,half:bigint,released:bigint,queued:bigint>>")
    return sizes.select("size", F.explode(of("size")).alias("s")).select("size", "s.*")


def paced(first_half: Iterator, report_rest: Iterator, size: int, lam_rep: int, lam_sam: int) -> Iterator[tuple[int, object]]:
    """(clock, element): phase-1 finds are queued and one leaves every ``alpha`` iterations; the stock covers phase 2.

    ``first_half`` yields elements as they are found, each preceded by as many None as draws were repeats.
    """
    s = schedule(size, lam_rep, lam_sam)
    queue: deque = deque()
    clock = found = 0
    for x in first_half:
        clock += lam_sam
        if x is None:
            continue
        queue.append(x)
        found += 1
        if found % s["alpha"] == 0:
            yield clock, queue.popleft()
        if found == s["half"]:
            break
    pause = max(1, size * lam_rep // max(1, len(queue)))
    while queue:
        clock += pause
        yield clock, queue.popleft()
    for x in report_rest:
        clock += lam_rep
        yield clock, x


class RandomEnumerator:
    """Iterate over a selection in random order at an even pace; an empty one ends at once.

    The first results come when half of them have been drawn; nothing is reported before the iteration asks for
    more than the queue of drawn results holds. ``timed()`` gives (clock, row) on the model clock, in which a draw
    takes ``lam_sam`` and a reported result ``lam_rep``.
    """

    def __init__(self, index: PatternIndex, request: DataFrame, seed: int, lam_rep: int = 1, lam_sam: int = 1) -> None:
        self.index, self.request, self.seed, self.pace = index, request, seed, (lam_rep, lam_sam)
        self.size = int(conj_size(index, request).first()["total"])

    def timed(self) -> Iterator[tuple[int, Row]]:
        attrs = self.index.attrs
        if self.size == 0:
            return
        draw = lambda n: sample_conj(self.index, self.request.withColumn("k", F.lit(n).cast("long")), self.seed, nil_rows=False)
        first = materialize(_first_half(self.size, attrs, draw, 20), "first-half") if self.size > 1 else None

        def drawn() -> Iterator[Row | None]:
            at = -1
            for r in first.orderBy("ord").toLocalIterator() if first is not None else ():
                yield from [None] * (r["draw_no"] - at - 1)  # draws of what had been seen
                at = r["draw_no"]
                yield Row(**{a: r[a] for a in attrs})

        def rest() -> Iterator[Row]:
            everything = report(self.index, self.request).drop("op_id")
            left = _second_half(everything, first, self.size, attrs, self.seed) if first is not None else everything.withColumn("ord", F.lit(0))
            yield from (Row(**{a: r[a] for a in attrs}) for r in left.orderBy("ord").toLocalIterator())

        yield from paced(drawn(), rest(), self.size, *self.pace)

    def __iter__(self) -> Iterator[Row]:
        yield from (row for _, row in self.timed())
