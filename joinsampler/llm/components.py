"""Connected components of a link table, by contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, materialize


def connected(links: DataFrame) -> DataFrame:
    """node, root for every node of ``links`` (a, b); root is some node of the component, one for each component.

    Each round every node points at the neighbour of least random rank, if that is below its own, and links are
    rewritten to what their ends point at; a round leaves a constant share of the nodes at most. Rounds are
    written to the shared folder; nothing but a flag reaches the driver.
    """
    by = lambda c: F.struct(F.xxhash64(F.col(c), F.lit(1)).alias("r"), F.col(c).alias("x"))
    edges, maps, old = links.select("a", "b"), [], None
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        up = both.groupBy("a").agg(F.min(by("b")).alias("m")).select(F.col("a").alias("node"), F.least(by("a"), F.col("m"))["x"].alias("up"))
        up = materialize(up, "components-up")
        maps.append(up)
        to = edges.join(up.select(F.col("node").alias("a"), F.col("up").alias("ua")), "a").join(up.select(F.col("node").alias("b"), F.col("up").alias("ub")), "b")
        edges = materialize(to.filter("ua <> ub").select(F.least("ua", "ub").alias("a"), F.greatest("ua", "ub").alias("b")).distinct(), "components-links")
        if old is not None:
            discard(old)
        old = edges
        if edges.isEmpty():
            break
    roots = maps[-1].select("node", F.col("up").alias("root"))
    for up in reversed(maps[:-1]):  # a node of an earlier round goes where its pointer went later
        roots = up.join(roots.withColumnRenamed("node", "up"), "up", "left").select("node", F.coalesce("root", "up").alias("root"))
    return roots
