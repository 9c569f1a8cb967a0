"""An index over relations that only grow: what a delta cannot have changed is kept."""

from __future__ import annotations

from collections.abc import Callable, Iterable, Mapping

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..relation import MULT, JoinInstance, Relation
from .alias import CHUNK
from .index import MessageCache, PatternIndex, build_index


def appended(old: Relation, delta: DataFrame, fresh: bool, keep: Callable[[DataFrame], DataFrame]) -> Relation:
    """``old`` with the rows of ``delta`` (the relation's attributes). ``fresh``: none of them is there yet or comes twice.

    Rows of a set that are already there change nothing; in a bag they count again.
    """
    delta = delta.select(*old.attrs)
    if old.semantics == "bag":
        both = old.df.unionByName(keep(delta.groupBy(*old.attrs).agg(F.count(F.lit(1)).alias(MULT))))
        return Relation(both.groupBy(*old.attrs).agg(F.sum(MULT).alias(MULT)), old.attrs, "bag")
    return Relation(old.df.unionByName(keep(delta if fresh else delta.subtract(old.df))), old.attrs, old.semantics)


class LiveIndex:
    """``index`` answers for all rows appended so far; an index handed out before stays as it was.

    The weights of a node depend on the relations at and below it. So an append rebuilds the nodes from the relation
    it goes to up to the root; all others keep their tables. ``keep`` should write them, as for ``build_index``:
    without it only plans are kept. Deletions are not supported.
    """

    def __init__(self, inst: JoinInstance, z: Iterable[str] = (), keep: Callable[[DataFrame, str], DataFrame] | None = None, chunk: int = CHUNK) -> None:
        self.z, self.keep, self.chunk = list(z), keep, chunk
        self.cache, self.appends = MessageCache(), 0
        self.index: PatternIndex = build_index(inst, self.z, chunk, keep, cache=self.cache)

    def append(self, deltas: Mapping[str, DataFrame], fresh: bool = False) -> PatternIndex:
        """Add rows to the relations named and bring the index up to date."""
        inst = self.index.inst
        if unknown := set(deltas) - set(inst.relations):
            raise KeyError(f"no relation {sorted(unknown)}")
        self.appends += 1
        relations = dict(inst.relations)
        for e, delta in deltas.items():
            relations[e] = appended(relations[e], delta, fresh, lambda df, e=e: self.keep(df, f"delta.{e}") if self.keep else df)
        grown = JoinInstance(relations)
        # untouched relations are not counted again
        grown.rows = {e: relations[e].df.count() if e in deltas else n for e, n in inst.rows.items()}
        cache = self.cache.without(deltas)
        self.index, self.cache = build_index(grown, self.z, self.chunk, self.keep, cache=cache), cache
        return self.index

    def follow(self, edge: str, stream: DataFrame, checkpoint: str) -> PatternIndex:
        """Append what a stream has for one relation, micro-batch by micro-batch, until it has no more.

        A batch that is replayed is appended once; rows that come again in another batch are told apart by ``append``.
        """
        seen = -1

        def each(batch: DataFrame, n: int) -> None:
            nonlocal seen
            if n > seen and not batch.isEmpty():
                self.append({edge: batch})
            seen = max(seen, n)

        stream.writeStream.foreachBatch(each).option("checkpointLocation", checkpoint).trigger(availableNow=True).start().awaitTermination()
        return self.index
