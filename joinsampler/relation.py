"""Relations, join instances and the full join."""

from __future__ import annotations

from collections.abc import Mapping
from dataclasses import dataclass
from functools import cached_property, reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .functions.scratch import in_parallel
from .plans.hypergraph import JoinTree, SchemaGraph, build_join_tree

MULT = "_mult"
#: Names that index and sample tables use themselves; no attribute may have them, nor start with an underscore.
RESERVED = {"w", "total", "degree", "chunks", "draw", "op_id", "k", "is_nil", "trial", "set_id", "ids", "owners", "probes", "gamma", "coin", "accepted", "ord", "phase", "cum", "t"}


@dataclass(frozen=True)
class Relation:
    """A set of tuples (``semantics='set'``), or a bag whose multiplicities are in the column ``_mult``."""

    df: DataFrame
    attrs: tuple[str, ...]
    semantics: str = "set"

    @classmethod
    def of(cls, df: DataFrame, columns: Mapping[str, str], semantics: str = "set", key: bool = False, allow_float: bool = False) -> Relation:
        """``columns`` maps source columns to attributes. ``key``: they contain a key, so nothing needs removing.

        Floating-point attributes are refused (equality of NaN and of signed zeros), maps have no equality.
        """
        rows = df.select(*(F.col(c).alias(a) for c, a in columns.items()))
        for f in rows.schema:
            if f.name.lower() in RESERVED or f.name.startswith("_"):
                raise ValueError(f"{f.name} is reserved")
            if isinstance(f.dataType, T.MapType) or not allow_float and isinstance(f.dataType, (T.DoubleType, T.FloatType)):
                raise TypeError(f"{f.name}: {f.dataType.simpleString()} can't be a join attribute")
        attrs = tuple(columns.values())
        if semantics == "bag":
            return cls(rows.groupBy(*attrs).agg(F.count(F.lit(1)).alias(MULT)), attrs, "bag")
        return cls(rows if key else rows.dropDuplicates(), attrs)

    def where(self, condition) -> Relation:
        return Relation(self.df.filter(condition), self.attrs, self.semantics)


class JoinInstance:
    """One relation for each hyperedge of an acyclic schema graph."""

    def __init__(self, relations: Mapping[str, Relation]) -> None:
        self.relations = dict(relations)
        self.graph = SchemaGraph.of({n: r.attrs for n, r in self.relations.items()})

    @cached_property
    def tree(self) -> JoinTree:
        return build_join_tree(self.graph)

    @property
    def spark(self) -> SparkSession:
        return next(iter(self.relations.values())).df.sparkSession

    @cached_property
    def rows(self) -> dict[str, int]:
        """Rows of each relation; their sum is the input size."""
        return dict(zip(self.relations, in_parallel(self.spark, [r.df.count for r in self.relations.values()]), strict=True))

    @property
    def size_in(self) -> int:
        return sum(self.rows.values())

    def order(self) -> list[str]:
        names = list(self.relations)
        try:
            near = self.tree.near
        except ValueError:  # cyclic: any order in which neighbours meet
            near = {n: [m for m in names if self.graph.by_name[n] & self.graph.by_name[m] and m != n] for n in names}
        out, left = [names[0]], names[1:]
        while left:
            n = next((m for m in left if any(k in near[m] for k in out)), left[0])
            out.append(n)
            left.remove(n)
        return out

    def full_join(self) -> DataFrame:
        """The natural join itself (a baseline and an oracle; the sampler never builds it). Bag multiplicities multiply."""
        seen: set[str] = set()
        out: DataFrame | None = None
        for n in self.order():
            r = self.relations[n]
            df = r.df.withColumnRenamed(MULT, f"{MULT}_{n}") if r.semantics == "bag" else r.df
            if out is None:
                out = df
            else:
                on = sorted(seen & set(r.attrs))
                out = out.join(df, on) if on else out.crossJoin(df)
            seen |= set(r.attrs)
        assert out is not None
        mults = [c for c in out.columns if c.startswith(MULT)]
        if mults:
            out = out.withColumn(MULT, reduce(lambda a, b: a * b, (F.col(c) for c in mults))).drop(*mults)
        return out.select(*sorted(seen), *([MULT] if mults else []))

    def select(self, condition: Mapping[str, object]) -> JoinInstance:
        """Push an equality condition into every relation that has its attributes."""
        out = {}
        for n, r in self.relations.items():
            for a, v in condition.items():
                if a in r.attrs:
                    r = r.where(F.col(a) == F.lit(v))
            out[n] = r
        return JoinInstance(out)
