"""Tables in the shared scratch folder: they cut lineage and survive lost executors."""

from __future__ import annotations

import atexit
import os
import re
import shutil
import tempfile
import threading
import uuid
from collections.abc import Callable, Iterable, Iterator
from concurrent.futures import Future, ThreadPoolExecutor
from contextlib import contextmanager

from pyspark import inheritable_thread_target
from pyspark.sql import DataFrame, SparkSession

#: Jobs that :func:`jobs` has running at a time.
JOBS = 8
_LOCK = threading.Lock()


def scratch_root(spark: SparkSession) -> str:
    """``spark.checkpoint.dir`` of the session. Where none is set, a temporary folder, on a single machine only (tests)."""
    with _LOCK:
        root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
        if not root:
            if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
                raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            root = tempfile.mkdtemp(prefix="scratch-")
            atexit.register(shutil.rmtree, root, True)
            spark.sparkContext._conf.set("spark.checkpoint.dir", root)
        return root


def new_path(spark: SparkSession, name: str) -> str:
    return os.path.join(scratch_root(spark), f"{name}-{uuid.uuid4().hex}")


def materialize(df: DataFrame, name: str) -> DataFrame:
    path = new_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def keeper(prefix: str):
    """A ``keep`` function for index builds: every table is written once and read by all later draws."""
    return lambda df, name: materialize(df, f"{prefix}-{name}")


@contextmanager
def jobs(spark: SparkSession) -> Iterator[Callable[[Callable[[], object]], Future]]:
    """``submit(step)`` for steps whose Spark jobs run side by side, so that small tables do not wait for each other.

    Steps start in the order of submission, so a step may wait for one submitted before it, and for no other.
    Leaving the block waits for all of them.
    """
    with ThreadPoolExecutor(JOBS) as pool:
        yield lambda step: pool.submit(inheritable_thread_target(spark)(step))


def in_parallel(spark: SparkSession, steps: Iterable[Callable[[], object]]) -> list:
    """Results of ``steps``, run by :func:`jobs`; nested calls have pools of their own."""
    steps = list(steps)
    if len(steps) < 2:
        return [f() for f in steps]
    with jobs(spark) as submit:
        return [x.result() for x in [submit(f) for f in steps]]
