"""Written tables in the folder that driver and executors share, checked broadcasts and code shipping."""

from __future__ import annotations

import atexit
import contextvars
import functools
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Callable

from pyspark.accumulators import Accumulator
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

_SHIPPED: set[str] = set()
_PACKED: dict[str, Accumulator] = {}
#: Folder of the call that is being run, whose tables go when it ends.
_CALL: contextvars.ContextVar[str | None] = contextvars.ContextVar("call", default=None)


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``.  A local session without it gets a folder of its own; a cluster must name one."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if found:
        return found.rstrip("/")
    context = spark.sparkContext
    known = context._jsc.sc().getCheckpointDir()
    if known.isDefined():
        return known.get().rstrip("/")
    if not context.master.partition("[")[0] == "local":
        raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    own = tempfile.mkdtemp(prefix="bitjoin-")
    atexit.register(shutil.rmtree, own, ignore_errors=True)
    context.setCheckpointDir(own)
    return shared_dir(spark)


def application_dir(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/bitjoin/{spark.sparkContext.applicationId}"


def scratch_path(spark: SparkSession, name: str) -> str:
    """A path that no other call gets, in the folder of the running call or of the application."""
    return f"{_CALL.get() or application_dir(spark)}/{name}-{uuid.uuid4().hex}"


def remove(spark: SparkSession, path: str) -> None:
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)


def clean(spark: SparkSession) -> None:
    """Remove all that this application has kept; results that were handed out are gone too."""
    remove(spark, application_dir(spark))


def keep(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts the lineage and survives lost executors."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def written(name: str) -> Callable:
    """Decorator of a function of a DataFrame: its result is written, and the tables it kept on the way are removed."""

    def wrap(f):
        @functools.wraps(f)
        def run(df: DataFrame, *args, **options) -> DataFrame:
            spark = df.sparkSession
            folder, path = scratch_path(spark, f"{name}-call"), scratch_path(spark, name)
            mark = _CALL.set(folder)
            try:
                out = f(df, *args, **options)
                out.write.parquet(path)
            finally:
                _CALL.reset(mark)
                remove(spark, folder)
            return spark.read.schema(out.schema).parquet(path)

        return run

    return wrap


def small_or_shuffled(df: DataFrame, row_limit: int) -> DataFrame:
    """Broadcast hint for a written table of at most ``row_limit`` rows; a larger one is left to shuffle joins."""
    return F.broadcast(df) if df.limit(row_limit + 1).count() <= row_limit else df


def packed(spark: SparkSession) -> Accumulator:
    """Records that tasks have written inside rows that hold many, without one a row."""
    context = spark.sparkContext
    if context.applicationId not in _PACKED:
        _PACKED[context.applicationId] = context.accumulator(0)
    return _PACKED[context.applicationId]


def ship(spark: SparkSession) -> None:
    """Send the package to the executors, once per application, so that Python workers can import it."""
    context = spark.sparkContext
    if context.applicationId in _SHIPPED:
        return
    root = os.path.dirname(os.path.dirname(os.path.abspath(__file__)))
    target = os.path.join(tempfile.mkdtemp(prefix="bitjoin-zip-"), "bitjoin_package.zip")
    atexit.register(shutil.rmtree, os.path.dirname(target), ignore_errors=True)
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as out:
        for folder, _, names in os.walk(root):
            for name in sorted(names):
                if name.endswith(".py"):
                    full = os.path.join(folder, name)
                    out.write(full, os.path.join("bitjoin", os.path.relpath(full, root)))
    context.addPyFile(target)
    _SHIPPED.add(context.applicationId)
