"""Uniform samples from a union of sets, with and without computing how many sets own an element.

A trial picks a set by its size and an element of it uniformly, so that each (set, element) pair is equally
likely; it is accepted with probability 1 / owners. The threshold method never counts the owners: the other sets
are asked in random order until one owns the element. One more than the misses has mean m / owners, so that
accepting when a uniform number in 1..m does not exceed it is the same coin. Over explicit sets the questions are
keyed lookups, in rounds that double (``lookup``); over disjunctions they are tests of one disjunct at a time.
The modes of :func:`accept` work on lists of owners that are known already: they check the law and the size
estimates, their ``probes`` say what asking one by one would cost.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.rng import BITS, below_long, random60
from ..functions.scratch import materialize
from .alias import CHUNK, build_alias, draw_alias
from .primitives import explode_draws, rank_by_number

ACCEPT = ("gamma", "gamma_arrow", "degree")
#: Fixed value: chance that an estimate is further off than its bound, that of five standard errors under the normal law.
MISS = 6e-7


def choose_set(trials: DataFrame, sizes: DataFrame, seed: int) -> DataFrame:
    """Trials (op_id, trial) with ``set_id``, drawn by size, and ``m``. ``sizes``: op_id, set_id, size (0 allowed).

    An alias table over the sizes of each operation: a trial looks up one bucket, however many sets there are.
    """
    m = sizes.groupBy("op_id").agg(F.count(F.lit(1)).cast("int").alias("m"))
    many = (m.agg(F.max("m")).first()[0] or 0) > CHUNK
    alias, groups = build_alias(sizes.withColumnRenamed("op_id", "_op"), ["_op"], ["set_id"], "size", CHUNK, many)
    p = draw_alias(trials.join(m, "op_id"), alias, groups, {"_op": "op_id"}, seed, [F.col("op_id"), F.col("trial"), "set"], "_s", many)
    return p.select(*trials.columns, F.col("_s.set_id").alias("set_id"), "m")


def accept(trials: DataFrame, seed: int, mode: str = "gamma") -> DataFrame:
    """Trials with ``probes``, ``gamma``, ``coin``, ``accepted``.

    Trials carry op_id, trial, set_id, ``ids`` (all set ids of the operation) and ``owners`` (those that own the
    element). ``degree`` counts them; ``gamma`` finds the first owner in the order of a keyed hash inside generated
    code; ``gamma_arrow`` does the same with a partial shuffle in Arrow batches.
    """
    if mode not in ACCEPT:
        raise ValueError(mode)
    m = F.size("ids").cast("long")
    key = [F.col("op_id"), F.col("trial")]
    if mode == "degree":
        deg = F.size("owners").cast("long")
        u = below_long(random60(seed, *key, "accept"), deg) + 1
        return trials.withColumns({"probes": m, "gamma": F.lit(None).cast("long"), "coin": u, "accepted": u == 1})
    if mode == "gamma_arrow":
        return _accept_arrow(trials, seed)
    order = F.expr(f"array_sort(transform(filter(ids, i -> i <> set_id), i -> struct(xxhash64({seed}L, op_id, trial, i, 'order') as h, array_contains(owners, i) as own)))")
    t = trials.withColumn("_first", F.array_position(F.transform(order, lambda x: x["own"]), True))
    probes = F.when(F.col("_first") > 0, F.col("_first")).otherwise(m - 1)
    gamma = F.when(F.col("_first") > 0, F.col("_first")).otherwise(m)
    u = below_long(random60(seed, *key, "accept"), m) + 1
    return t.withColumns({"probes": probes, "gamma": gamma, "coin": u}).withColumn("accepted", F.col("coin") <= F.col("gamma")).drop("_first")


def second_owner_misses(m: int, mine: int, owns: Callable[[int], bool], rng: np.random.Generator) -> tuple[int, int]:
    """(misses, sets asked): the others in random order, until one owns the element."""
    misses = 0
    for at in random_order(m, mine, rng):
        if owns(at):
            return misses, misses + 1
        misses += 1
    return misses, misses


def _accept_arrow(trials: DataFrame, seed: int) -> DataFrame:
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            at = {n: b.column(i) for i, n in enumerate(b.schema.names)}
            probes, gammas, us = [], [], []
            for op, trial, mine, ids, owners in zip(*(at[n].to_pylist() for n in ("op_id", "trial", "set_id", "ids", "owners")), strict=True):
                rng = np.random.default_rng([seed & 0xFFFFFFFF, op & 0xFFFFFFFFFFFF, trial])
                own = set(owners)
                misses, asked = second_owner_misses(len(ids), ids.index(mine), lambda k, ids=ids, own=own: ids[k] in own, rng)
                probes.append(asked)
                gammas.append(misses + 1)
                us.append(int(rng.integers(1, len(ids) + 1)))
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(probes, pa.int64()), pa.array(gammas, pa.int64()), pa.array(us, pa.int64()), pa.array([u <= g for u, g in zip(us, gammas, strict=True)])], [*b.schema.names, "probes", "gamma", "coin", "accepted"])

    from pyspark.sql import types as T

    new = [T.StructField(n, T.LongType()) for n in ("probes", "gamma", "coin")]
    return trials.mapInArrow(run, T.StructType([*trials.schema.fields, *new, T.StructField("accepted", T.BooleanType())]))


def random_order(m: int, mine: int, rng: np.random.Generator) -> Iterator[int]:
    """Positions 0..m-1 but ``mine`` in random order, made as they are needed."""
    moved: dict[int, int] = {}
    for left in range(m - 1, 0, -1):
        k = int(rng.integers(left))
        at = moved.get(k, k)
        moved[k] = moved.get(left - 1, left - 1)
        yield at if at < mine else at + 1


def _asks(seed: int, low: int, high: int):
    """The sets that each open trial asks in places ``low`` to ``high`` of its random order."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[list] = [[], [], [], [], []]
            for op, trial, mine, elem, ids in zip(*(c.to_pylist() for c in b.columns), strict=True):
                rng = np.random.default_rng([seed & 0xFFFFFFFF, op & 0xFFFFFFFFFFFF, trial])
                for place, at in zip(range(high), random_order(len(ids), ids.index(mine), rng), strict=False):
                    if place >= low:
                        for column, value in zip(out, (op, trial, elem, place, ids[at]), strict=True):
                            column.append(value)
            types = [*(b.column(k).type for k in (0, 1, 3)), pa.int64(), b.column(2).type]
            yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(out, types, strict=True)], ["op_id", "trial", "elem", "place", "ask"])

    return run


def accept_by_lookup(trials: DataFrame, sets: DataFrame, seed: int) -> DataFrame:
    """Trials (op_id, trial, set_id, elem, ids) with ``probes`` (lookups made), ``gamma``, ``coin``, ``accepted``.

    Each round asks every open trial's next sets whether they own the element, twice as many as the round before:
    a join on (set, element). A trial is closed by the first owner or when no set is left.
    """
    types = {f.name: f.dataType.simpleString() for f in trials.schema}
    state = trials.select("op_id", "trial", "set_id", "elem", "ids")
    owned, low, high, closed = sets.select(F.col("set_id").alias("ask"), "elem"), 0, 1, None
    m = F.size("ids").cast("long")
    while True:
        asks = state.mapInArrow(_asks(seed, low, high), f"op_id {types['op_id']}, trial {types['trial']}, elem {types['elem']}, place long, ask {types['set_id']}")
        first = asks.join(owned, ["ask", "elem"], "left_semi").groupBy("op_id", "trial").agg(F.min("place").alias("place"))
        met = materialize(state.join(first, ["op_id", "trial"], "left"), "union-asked")
        over = F.col("place").isNotNull() | (m - 1 <= high)
        done = met.filter(over).withColumns({"gamma": F.coalesce(F.col("place") + 1, m), "probes": F.least(F.lit(high).cast("long"), m - 1)}).drop("place")
        closed = done if closed is None else closed.unionByName(done)
        state = met.filter(~over).drop("place")
        if state.isEmpty():
            break
        low, high = high, 2 * high + 1
    coin = below_long(random60(seed, F.col("op_id"), F.col("trial"), "accept"), m) + 1
    return closed.withColumn("coin", coin).withColumn("accepted", F.col("coin") <= F.col("gamma"))


def coverage_steps(trials: DataFrame, seed: int) -> DataFrame:
    """Trials with ``steps``: sets drawn with replacement until one owns the element (comparator for size estimates).

    The textbook coverage walk forgets which sets it has asked, so its count is geometric with mean m / owners and
    no bound; the threshold's count has the same mean and never exceeds m.
    """
    from pyspark.sql import types as T

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            steps = []
            for op, trial, ids, owners in zip(*(b.column(b.schema.get_field_index(n)).to_pylist() for n in ("op_id", "trial", "ids", "owners")), strict=True):
                rng, own, n = np.random.default_rng([seed & 0xFFFFFFFF, op & 0xFFFFFFFFFFFF, trial, 1]), set(owners), 1
                while ids[int(rng.integers(len(ids)))] not in own:
                    n += 1
                steps.append(n)
            yield pa.RecordBatch.from_arrays([*b.columns, pa.array(steps, pa.int64())], [*b.schema.names, "steps"])

    return trials.mapInArrow(run, T.StructType([*trials.schema.fields, T.StructField("steps", T.LongType())]))


def first_accepted(trials: DataFrame, quota: DataFrame) -> DataFrame:
    """The first ``k`` accepted trials of every operation in trial order, numbered ``draw``; quota: op_id, k.

    Only a prefix by trial number keeps the law: which trials are accepted must not decide where to stop.
    """
    return rank_by_number(trials.filter("accepted"), "trial", [], 100_000, "draw", ("op_id",)).join(quota, "op_id").filter("draw < k")


def explode_trials(quota: DataFrame, per_draw: int, slack: int = 32) -> DataFrame:
    """(op_id, trial) rows: ``per_draw`` trials for each wanted draw, and some more."""
    n = F.col("k") * per_draw + slack
    return explode_draws(quota.filter("k > 0").select("op_id", n.cast("long").alias("k")), "trial").drop("k")


class ExplicitSets:
    """A family of sets as a table (set_id, elem), with one operation over a list of its sets."""

    def __init__(self, sets: DataFrame) -> None:
        self.sets = sets

    def sizes(self, ops: DataFrame) -> DataFrame:
        """ops: op_id, set_id. A listed set without elements has size 0; a set may be listed twice under two ids."""
        n = self.sets.groupBy("set_id").agg(F.count(F.lit(1)).alias("size"))
        return ops.join(n, "set_id", "left").select("op_id", "set_id", F.coalesce("size", F.lit(0)).alias("size"))

    def trials(self, ops: DataFrame, quota: DataFrame, seed: int, per_draw: int, owners: bool = True) -> DataFrame:
        """op_id, trial, set_id, elem, ids, and owners if they are wanted."""
        sizes = self.sizes(ops)
        t = choose_set(explode_trials(quota, per_draw), sizes, seed)
        # numbers of the elements of a set, by hash ranges: a set of any size is spread over tasks
        count = self.sets.groupBy("set_id").agg(F.count(F.lit(1)).alias("_n"))
        most = count.agg(F.max("_n")).first()[0] or 1
        place = rank_by_number(self.sets.withColumn("_h", random60(0, F.col("set_id"), F.col("elem"), "order")), "_h", ["elem"], (1 << BITS) // (1 + most // 100_000), "_b", ("set_id",))
        t = t.join(count, "set_id").withColumn("_b", random60(seed, F.col("op_id"), F.col("trial"), "bucket") % F.col("_n"))
        t = t.join(place.select("set_id", "_b", "elem"), ["set_id", "_b"])
        ids = ops.groupBy("op_id").agg(F.array_sort(F.collect_list("set_id")).alias("ids"))
        t = t.join(ids, "op_id").select("op_id", "trial", "set_id", "elem", "ids")
        if not owners:
            return t
        mine = self.sets.join(t.select("elem").distinct(), "elem").groupBy("elem").agg(F.collect_set("set_id").alias("_owners"))
        return t.join(mine, "elem").select("op_id", "trial", "set_id", "elem", "ids", F.array_intersect("ids", "_owners").alias("owners"))

    def judged(self, ops: DataFrame, quota: DataFrame, seed: int, per_draw: int, mode: str = "lookup") -> DataFrame:
        """Trials with ``probes``, ``gamma``, ``coin``, ``accepted``."""
        if mode == "lookup":
            return accept_by_lookup(materialize(self.trials(ops, quota, seed, per_draw, owners=False), "union-trials"), self.sets, seed)
        return accept(self.trials(ops, quota, seed, per_draw), seed, mode)

    def sample(self, ops: DataFrame, quota: DataFrame, seed: int, mode: str = "lookup", per_draw: int | None = None) -> DataFrame:
        """op_id, draw, trial, elem, probes: ``k`` uniform elements of each union; none if all its sets are empty.

        Rounds double the trials until every quota is met; trials do not depend on the round, so that the result
        is the prefix of one stream.
        """
        per_draw = per_draw or 4
        want = quota.join(self.sizes(ops).groupBy("op_id").agg(F.sum("size").alias("_n")).filter("_n > 0"), "op_id").agg(F.sum("k")).first()[0] or 0
        for _ in range(20):
            done = materialize(first_accepted(self.judged(ops, quota, seed, per_draw, mode), quota).select("op_id", "draw", "trial", "elem", "probes"), "union-accepted")
            if done.count() >= want:
                return done
            per_draw *= 4
        raise RuntimeError("too many rounds")

    def owns(self, questions: DataFrame) -> DataFrame:
        """Questions (set_id, elem, ...) with ``owned``: the membership call of a family."""
        return questions.join(self.sets.withColumn("owned", F.lit(True)), ["set_id", "elem"], "left").withColumn("owned", F.coalesce("owned", F.lit(False)))

    def exact(self, ops: DataFrame) -> DataFrame:
        """op_id, m, total (sum of sizes), distinct (size of the union)."""
        e = ops.join(self.sets, "set_id", "left").groupBy("op_id").agg(F.count("elem").alias("total"), F.countDistinct("elem").alias("distinct"))
        return e.join(ops.groupBy("op_id").agg(F.count(F.lit(1)).alias("m")), "op_id").select("op_id", "m", "total", "distinct")


def estimate_union_size(trials: DataFrame, total: Column, how: str = "gamma") -> DataFrame:
    """op_id, trials, estimate, std_error, bound of the union's size from judged trials.

    ``gamma``: total * mean(gamma) / m, unbiased since the mean of 1 / owners over pairs is n / N. ``degree``:
    total * mean(1 / owners). ``rate``: total * share of accepted trials. ``coverage``: as ``gamma``, with the
    steps of :func:`coverage_steps`.

    ``bound``: the estimate is off by more with probability ``MISS`` at most, at any number of trials. The standard
    error alone says nothing of what few trials have not met: where elements of several sets are rare, all trials may
    agree and it is zero. So the empirical Bernstein inequality adds a term for the range of a trial's value (1/m to 1).
    Steps of the coverage walk have no range: null.
    """
    m = F.col("m") if "m" in trials.columns else F.size("ids")
    if how == "degree":
        x = 1 / F.size("owners")
    else:
        x = F.col("accepted").cast("int") if how == "rate" else F.col("gamma" if how == "gamma" else "steps") / m
    x = x.cast("double")
    n = F.max(total.cast("double"))
    trials_n, tail = F.count(F.lit(1)), float(np.log(3 / MISS))
    width = F.lit(None).cast("double") if how == "coverage" else F.lit(1.0) if how == "rate" else 1 - 1 / F.max(m)
    bound = n * (F.coalesce(F.stddev_pop(x), F.lit(0.0)) * F.sqrt(2 * tail / trials_n) + 3 * tail * width / trials_n)
    return trials.groupBy("op_id").agg(trials_n.alias("trials"), (n * F.avg(x)).alias("estimate"), (n * F.coalesce(F.stddev_samp(x), F.lit(0.0)) / F.sqrt(trials_n)).alias("std_error"), bound.alias("bound"))
