"""A sampled join as a table that SQL can read."""

from __future__ import annotations

from collections.abc import Mapping

from pyspark.sql import SparkSession

from ..functions.scratch import materialize
from ..operators.index import build_index, conj_size
from ..operators.sample import requests_of, sample_conj
from ..relation import JoinInstance


def register_sampled_view(spark: SparkSession, name: str, inst: JoinInstance, z: list[str], condition: Mapping[str, object], k: int, seed: int) -> dict[str, int]:
    """Create the view ``name`` with ``k`` uniform results of the selection; returns its exact size.

    The draws are written once: a view that drew anew would still give the same rows, as they depend on the seed
    alone, but would pay for it with every query.
    """
    index = build_index(inst, z)
    request = requests_of(spark, [condition], k, index)
    materialize(sample_conj(index, request, seed, nil_rows=False).drop("is_nil"), name).createOrReplaceTempView(name)
    return {"size": int(conj_size(index, request).first()["total"])}
