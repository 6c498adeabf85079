"""What every job of this package needs from the session it is given.

Nothing here changes a setting of the session. Intermediate tables go to the folder named by
``spark.checkpoint.dir``, which all executors share; only where that is unset (tests) a temporary
folder of this machine stands in, and only in local mode.
"""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
import zipfile

from pyspark.sql import DataFrame, SparkSession

_PACKAGE = os.path.dirname(os.path.abspath(__file__))
_SHIPPED = "_subspace_shipped_to"


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors see; sets a checkpoint folder only if none is set."""
    context = spark.sparkContext
    named = spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()
    if not named:
        if not context.master.startswith("local") or context.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = tempfile.mkdtemp(prefix="subspace-")
        atexit.register(shutil.rmtree, named, True)
    if not context.getCheckpointDir():
        context.setCheckpointDir(named)
    return named


def ship(spark: SparkSession) -> None:
    """Give the Python workers this package, once for each SparkContext."""
    context = spark.sparkContext
    if getattr(context, _SHIPPED, False):
        return
    folder = tempfile.mkdtemp(prefix="subspace-src-")
    atexit.register(shutil.rmtree, folder, True)
    archive = os.path.join(folder, "subspace_src.zip")
    with zipfile.ZipFile(archive, "w") as z:
        for top, _, names in os.walk(_PACKAGE):
            for name in sorted(names):
                if name.endswith(".py"):
                    full = os.path.join(top, name)
                    z.write(full, os.path.join("subspace", os.path.relpath(full, _PACKAGE)))
    context.addPyFile(archive)
    setattr(context, _SHIPPED, True)


def fresh_folder(spark: SparkSession, label: str) -> str:
    """A path of its own in the shared folder, for tables that go when the driver ends."""
    folder = f"{shared_dir(spark)}/subspace-{spark.sparkContext.applicationId}"
    _remove_at_exit(folder)
    return f"{folder}/{label}-{uuid.uuid4().hex}"


def stage(df: DataFrame, label: str, *, partition_by: list[str] | None = None, options: dict | None = None) -> DataFrame:
    """Write ``df`` as a table in the shared folder and read it back: a cut of lineage that
    survives the loss of executors and that several consumers can read without a second run."""
    spark = df.sparkSession
    path = fresh_folder(spark, label)
    writer = df.write.options(**(options or {}))
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


_leftover: set[str] = set()


def _remove_at_exit(folder: str) -> None:
    """Tables of an application go when its driver ends. A folder that only Spark reaches is left to the cluster's own
    cleaning, as Spark may have stopped by then."""
    local = folder.removeprefix("file://").removeprefix("file:")
    if local.startswith("/") and folder not in _leftover:
        _leftover.add(folder)
        atexit.register(shutil.rmtree, local, True)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given tables, by a path that only Spark needs to understand."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
