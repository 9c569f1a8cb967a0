"""Uniform samples of a join under a disjunction of equality conjunctions."""

from __future__ import annotations

from collections.abc import Iterator, Mapping
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..condition import Dnf, dnf_requests
from ..functions.rng import BIG
from ..functions.scratch import materialize
from ..relation import JoinInstance
from .index import PatternIndex, build_many, conj_size
from .sample import draw_component
from .union import accept, choose_set, estimate_union_size, explode_trials, first_accepted, second_owner_misses


def _types(inst: JoinInstance) -> dict:
    return {a: r.df.schema[a].dataType for r in inst.relations.values() for a in r.attrs}


class DnfSampler:
    """One index for each distinct attribute set of the conditions; an operation is one DNF.

    Building raises if some pattern is infeasible, unless every operation with it has an empty disjunct, which
    makes it the whole join.
    """

    def __init__(self, inst: JoinInstance, ops: list[Dnf], indexes: Mapping[frozenset[str], PatternIndex] | None = None) -> None:
        self.inst = inst
        self.ops = [Dnf(((),)) if d.is_true else d for d in ops]
        self.patterns = list(dict.fromkeys(p for d in self.ops for p in d.patterns))
        self._sizes: DataFrame | None = None
        self.indexes = dict(indexes) if indexes is not None else build_many(inst, self.patterns)

    def requests(self, spark: SparkSession) -> DataFrame:
        return dnf_requests(spark, self.ops, _types(self.inst))

    def sizes(self, spark: SparkSession) -> DataFrame:
        """op_id, disjunct_id, size: one lookup for each disjunct in the index of its pattern, made once and kept."""
        if self._sizes is None:
            self._sizes = materialize(self._lookups(spark), "dnf-sizes")
        return self._sizes

    def _lookups(self, spark: SparkSession) -> DataFrame:
        r = self.requests(spark)
        out = []
        for i, p in enumerate(self.patterns):
            own = r.filter(F.col("pattern_id") == i)
            one = own.withColumn("_id", F.struct("op_id", "disjunct_id")).select(F.col("_id").alias("op_id"), *sorted(p))
            out.append(conj_size(self.indexes[p], one).select(F.col("op_id.op_id").alias("op_id"), F.col("op_id.disjunct_id").alias("disjunct_id"), F.col("total").alias("size")))
        return reduce(DataFrame.unionByName, out)

    def trials(self, spark: SparkSession, quota: DataFrame, seed: int, per_draw: int = 4, owners: bool = True) -> DataFrame:
        """op_id, trial, set_id, attributes; ids and owners if wanted, by the equalities alone, since a draw is in the join."""
        r = self.requests(spark)
        sizes = self.sizes(spark).withColumnRenamed("disjunct_id", "set_id")
        t = choose_set(explode_trials(quota, per_draw), sizes, seed)
        t = t.join(r.select("op_id", F.col("disjunct_id").alias("set_id"), *r.columns[2:]), ["op_id", "set_id"])
        attrs, parts = sorted(self.inst.graph.attrs), []
        for i, p in enumerate(self.patterns):
            ix = self.indexes[p]
            d = t.filter(F.col("pattern_id") == i).select("op_id", "trial", "set_id", *sorted(p))
            for c in range(len(ix.parts)):
                d = draw_component(d, ix, c, seed, ["op_id", "trial"])
            own = [F.col(f"_v{next(c for c, x in enumerate(ix.parts) if any(a in n.attrs for n in x.plan.preorder))}_{a}").alias(a) for a in attrs]
            parts.append(d.select("op_id", "trial", "set_id", *own))
        drawn = reduce(DataFrame.unionByName, parts)
        if not owners:
            return drawn
        z = [c for c in r.columns if c not in ("op_id", "disjunct_id", "pattern_id")]
        lists = r.groupBy("op_id").agg(F.array_sort(F.collect_list(F.struct("disjunct_id", *(F.col(a).alias(f"z_{a}") for a in z)))).alias("_ds"))
        drawn = drawn.join(F.broadcast(lists) if len(self.ops) * max(len(d.disjuncts) for d in self.ops) <= 100_000 else lists, "op_id")
        test = " and ".join([f"(d.z_{a} is null or d.z_{a} = {a})" for a in z] or ["true"])
        return drawn.select("op_id", "trial", "set_id", *attrs, F.expr("transform(_ds, d -> d.disjunct_id)").alias("ids"), F.expr(f"transform(filter(_ds, d -> {test}), d -> d.disjunct_id)").alias("owners"))

    def judged(self, spark: SparkSession, quota: DataFrame, seed: int, per_draw: int, mode: str = "lazy") -> DataFrame:
        """Trials with ``m``, ``probes`` (disjuncts tested), ``gamma``, ``coin``, ``accepted``.

        ``lazy`` tests the other disjuncts one by one in random order up to the first that holds; the other modes
        are those of :func:`.union.accept`, which need all owners.
        """
        if mode == "lazy":
            return _accept_lazily(self.trials(spark, quota, seed, per_draw, owners=False), self.ops, seed)
        return accept(self.trials(spark, quota, seed, per_draw), seed, mode).withColumn("m", F.size("ids").cast("long"))

    def sample(self, spark: SparkSession, k: int, seed: int, mode: str = "lazy") -> DataFrame:
        """op_id, draw, trial, is_nil, attributes, probes: ``k`` uniform results of each operation; nil if it has none."""
        totals = self.sizes(spark).groupBy("op_id").agg(F.sum("size").cast(BIG).alias("n"))
        quota = totals.filter("n > 0").select("op_id", F.lit(k).cast("long").alias("k"))
        want, per_draw = quota.count() * k, 3
        attrs = sorted(self.inst.graph.attrs)
        for _ in range(20):
            done = materialize(first_accepted(self.judged(spark, quota, seed, per_draw, mode), quota).select("op_id", "draw", "trial", *attrs, "probes"), "dnf-accepted")
            if done.count() >= want:
                break
            per_draw *= 4
        else:
            raise RuntimeError("too many rounds")
        out = done.select("op_id", "draw", "trial", F.lit(False).alias("is_nil"), *attrs, "probes")
        nil = totals.filter("n = 0").select("op_id", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(k - 1).cast("long"))).alias("draw"), F.lit(None).cast("long").alias("trial"), F.lit(True).alias("is_nil"), *(F.lit(None).cast(out.schema[a].dataType).alias(a) for a in attrs), F.lit(None).cast("long").alias("probes"))
        return out.unionByName(nil)

    def estimate(self, spark: SparkSession, trials: int, seed: int, how: str = "gamma") -> DataFrame:
        totals = self.sizes(spark).groupBy("op_id").agg(F.sum("size").cast(BIG).alias("n"))
        quota = totals.filter("n > 0").select("op_id", F.lit(trials).cast("long").alias("k"))
        t = self.judged(spark, quota, seed, 1, "degree" if how == "degree" else "lazy").join(totals, "op_id")
        return estimate_union_size(t, F.col("n"), how)


def _accept_lazily(trials: DataFrame, ops: list[Dnf], seed: int) -> DataFrame:
    """The threshold over disjunctions: a disjunct is tested only when it is asked, and asking ends at the first that holds."""
    names = trials.columns
    tests = [[[(names.index(a), v) for a, v in d] for d in op.disjuncts] for op in ops]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            out: list[list] = [[], [], [], [], []]
            for row in zip(*(c.to_pylist() for c in b.columns), strict=True):
                op, trial, mine = row[:3]
                rng = np.random.default_rng([seed & 0xFFFFFFFF, op & 0xFFFFFFFFFFFF, trial])
                own = tests[op]
                misses, asked = second_owner_misses(len(own), mine, lambda k, own=own, row=row: all(row[at] == v for at, v in own[k]), rng)
                coin = int(rng.integers(1, len(own) + 1))
                for column, value in zip(out, (len(own), asked, misses + 1, coin, coin <= misses + 1), strict=True):
                    column.append(value)
            yield pa.RecordBatch.from_arrays([*b.columns, *(pa.array(x, pa.int64()) for x in out[:4]), pa.array(out[4], pa.bool_())], [*names, "m", "probes", "gamma", "coin", "accepted"])

    new = [T.StructField(n, T.LongType()) for n in ("m", "probes", "gamma", "coin")]
    return trials.mapInArrow(run, T.StructType([*trials.schema.fields, *new, T.StructField("accepted", T.BooleanType())]))


def degree_by_pattern(samples: DataFrame, requests: DataFrame) -> DataFrame:
    """Samples (op_id, draw, attributes) with ``owners_n``: one hash lookup for each distinct pattern instead of m tests."""
    z = [c for c in requests.columns if c not in ("op_id", "disjunct_id", "pattern_id")]
    patterns = {r["pattern_id"]: [a for a in z if r[a] is not None] for r in requests.dropDuplicates(["pattern_id"]).collect()}
    out = samples.withColumn("owners_n", F.lit(0).cast("long"))
    for i, own in patterns.items():
        n = requests.filter(F.col("pattern_id") == i).groupBy("op_id", *own).agg(F.count(F.lit(1)).alias("_n"))
        out = out.join(n, ["op_id", *own], "left").withColumn("owners_n", F.col("owners_n") + F.coalesce("_n", F.lit(0))).drop("_n")
    return out


def pad_dnf(z: Mapping[str, object], others: list[Mapping[str, object]]) -> Dnf:
    """A conjunction as a disjunction whose other members hold values outside every domain: they add nothing."""
    return Dnf.of(z, *others)
