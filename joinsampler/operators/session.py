"""Operations that never share a stream of random numbers."""

from __future__ import annotations

from collections.abc import Mapping
from threading import Lock

from pyspark.sql import DataFrame

from .index import PatternIndex
from .sample import requests_of, sample_conj


class Session:
    """Numbers operations for one seed, from several threads too, so that no two get the same (seed, op_id).

    Draws depend on seed and op_id alone: a caller who numbers operations alone and uses a number twice gets the same
    samples again, here every call has fresh ones. ``state`` is what a later session passes as ``first`` to go on.
    """

    def __init__(self, seed: int, first: int = 0) -> None:
        self.seed, self._next, self._lock = seed, first, Lock()

    @property
    def state(self) -> int:
        return self._next

    def next_op(self, count: int = 1) -> range:
        """``count`` operation numbers that no other call gets."""
        if count < 0:
            raise ValueError(count)
        with self._lock:
            self._next += count
            return range(self._next - count, self._next)

    def sample(self, index: PatternIndex, conditions: list[Mapping[str, object]], k: int) -> DataFrame:
        """op_id, draw, is_nil, attributes: ``k`` uniform results for each condition, in the order of new numbers."""
        ids = self.next_op(len(conditions))
        requests = requests_of(index.inst.spark, conditions, k, index)
        return sample_conj(index, requests.withColumn("op_id", requests["op_id"] + ids.start), self.seed)
