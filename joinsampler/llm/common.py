"""What the operators share: scratch tables, row keys, gapless distributed ranks."""

from __future__ import annotations

import atexit
import os
import re
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

#: Unicode-independent word pattern: anything between ASCII white space.
WORD = r"[^\x20\x09-\x0D]+"
SPACES = r"[\x20\x09-\x0D]+"
#: Bytes of a table up to which it may be broadcast.
BROADCAST_BYTES = 64 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def scratch_root(spark: SparkSession) -> str:
    """The shared folder of the cluster. Where none is set, a temporary one, on a single machine only (tests)."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not root:
        if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        root = tempfile.mkdtemp(prefix="scratch-")
        atexit.register(shutil.rmtree, root, True)
        spark.sparkContext._conf.set("spark.checkpoint.dir", root)
    return root


def materialize(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared scratch folder and read it again: cuts the lineage, survives lost executors."""
    path = os.path.join(scratch_root(df.sparkSession), f"{name}-{uuid.uuid4().hex}")
    df.write.parquet(path)
    out = df.sparkSession.read.schema(df.schema).parquet(path)
    out._scratch_path = path
    return out


def discard(df: DataFrame) -> None:
    """Delete a table that :func:`materialize` wrote and that no later plan reads."""
    jvm, path = df.sparkSession._jvm, df._scratch_path
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(where, True)


def tidy(df: DataFrame) -> None:
    """Have the driver collect its garbage: Spark frees the shuffles and broadcasts of a plan once the plan is.

    A heap that has been collected is given back. Meant for the end of a step of many jobs.
    """
    df.sparkSession._jvm.System.gc()


def small(df: DataFrame, size: Column) -> bool:
    """Whether the sum of ``size`` (bytes of a row) over ``df`` allows a broadcast. The rows are counted, not estimated."""
    return int(df.agg(F.sum(size.cast("long"))).first()[0] or 0) <= BROADCAST_BYTES


def wrapped(docs: DataFrame, **helpers: Column) -> DataFrame:
    """``docs`` as one struct column ``row`` beside ``helpers``, so that no column of theirs can clash with a helper.

    ``select("row.*")`` gives them back.
    """
    return docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("row"), *(c.alias(n) for n, c in helpers.items()))


def document_key() -> dict[str, Column]:
    """What :func:`keyed` calls ``doc_id`` and ``dg``, for :func:`wrapped`."""
    return {"doc_id": F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))), "dg": F.xxhash64("text")}


def text_bytes(docs: DataFrame, column: str = "text") -> int:
    """Bytes of all texts; one narrow aggregate, used to size buckets to the input."""
    return int(docs.agg(F.sum(F.octet_length(column))).first()[0] or 0)


def keyed(docs: DataFrame, columns: tuple[str, ...] = ("doc_id", "text")) -> DataFrame:
    """``doc_id``, ``dg`` (hash of the text) and the text.

    A document is the pair (doc_id, text): repeated rows are one document and get one result each, rows that
    share only the doc_id are documents of their own. A null doc_id comes before all others.
    """
    return docs.select(
        F.coalesce(F.col(columns[0]).cast("long"), F.lit(-(2**63))).alias("doc_id"),
        F.xxhash64(columns[1]).alias("dg"),
        F.col(columns[1]).cast("string").alias("text"),
    )


def dealt(df: DataFrame, tasks: int, *keys: str) -> DataFrame:
    """``df`` by ``keys`` in as many partitions as there is work for, if the session's number is below that."""
    now = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return df.repartition(min(tasks, 100_000), *keys) if tasks > now else df


def id_out(name: str = "doc_id") -> Column:
    return F.when(F.col(name) != -(2**63), F.col(name))


def with_rank(df: DataFrame, key: list[str], spread: Column, order: list[Column], rows: int, out: str, per_bin: int = 20_000) -> DataFrame:
    """Gapless 0-based rank within ``key``, also for a key that holds most rows.

    Rows go to bins by ``spread`` (a hash); a bin's first rank is the sum of the bins before it, so that only a
    bin is ever sorted in one task. ``order`` breaks ties within a bin.
    """
    bins = max(1, -(-rows // per_bin))
    df = df.withColumn("_bin", F.pmod(spread, F.lit(bins)).cast("int"))
    before = Window.partitionBy(*key).orderBy("_bin").rowsBetween(Window.unboundedPreceding, -1)
    base = df.groupBy(*key, "_bin").agg(F.count(F.lit(1)).alias("_n")).select(*key, "_bin", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_base"))
    ranked = df.withColumn("_rn", F.row_number().over(Window.partitionBy(*key, "_bin").orderBy(*order)))
    return ranked.join(base, [*key, "_bin"]).withColumn(out, F.col("_base") + F.col("_rn") - 1).drop("_bin", "_rn", "_base")
