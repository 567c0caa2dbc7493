"""Helpers shared by the operators: reading tables, scratch folders, passing rows through Arrow functions."""

from __future__ import annotations

import contextlib
import uuid
from collections.abc import Callable

from pyspark import cloudpickle
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import text as tx


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Scratch paths that this process has handed out and not yet removed.
_scratch: list[str] = []


def scratch(spark: SparkSession, what: str) -> str:
    """A new path below the shared folder of the session (``spark.checkpoint.dir``). Where none is set, a local
    session uses its warehouse folder, as in tests; a cluster must name one, for executors share no other."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        base = spark.conf.get("spark.sql.warehouse.dir")
    _scratch.append(f"{base.rstrip('/')}/treesample-{what}-{uuid.uuid4().hex}")
    return _scratch[-1]


@contextlib.contextmanager
def scratch_scope(spark: SparkSession):
    """Removes at its end the scratch tables that were made inside; results must have been read or written by then."""
    before = len(_scratch)
    try:
        yield
    finally:
        for path in _scratch[before:]:
            where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
            where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)
        del _scratch[before:]


def send(spark: SparkSession, value):
    """Broadcasts an object of this subpackage by value: executors need not have its class on their path."""
    return spark.sparkContext.broadcast({"pickled": cloudpickle.dumps(value)})


def received(sent) -> object:
    """What ``send`` sent; unpickled once in each worker."""
    held = sent.value
    if "value" not in held:
        held["value"] = cloudpickle.loads(held["pickled"])
    return held["value"]


def stored(df: DataFrame, what: str) -> DataFrame:
    """The rows, written to the shared folder and read back: the lineage ends there, and a lost executor
    costs no recomputation."""
    spark = df.sparkSession
    path = scratch(spark, what)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def stored_clean(df: DataFrame, what: str) -> DataFrame:
    """As ``stored``; Spark removes the shuffle files of the job as soon as the rows are written, where they else stay
    on the disks until the driver happens to collect its garbage. Lost ones are made anew by a retry."""
    conf, key = df.sparkSession.conf, "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = conf.get(key, "false")
    conf.set(key, "true")
    try:
        return stored(df, what)
    finally:
        conf.set(key, before)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def free_name(df: DataFrame, base: str) -> str:
    """A column name that doesn't clash with those of ``df``."""
    have = {c.lower() for c in df.columns}
    name, k = base, 0
    while name.lower() in have:
        k += 1
        name = f"{base}_{k}"
    return name


def give_back() -> None:
    """Returns the memory that a task has used to the system: Python workers outlive tasks, and the functions of
    each task, pickled by value, bring globals of their own."""
    import ctypes
    import gc

    import pyarrow as pa

    tx._state.clear()
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only where the C library has it
        ctypes.CDLL(None).malloc_trim(0)


def map_arrow(df: DataFrame, fn: Callable, schema: T.StructType | str) -> DataFrame:
    """``mapInArrow``; a worker gives its memory back at the end of a task."""

    def run(batches):
        try:
            yield from fn(batches)
        finally:
            give_back()

    return df.mapInArrow(run, schema)


def long_or_null(name: str):
    return F.col(name).cast("long").alias(name)
