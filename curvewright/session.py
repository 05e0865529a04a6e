"""What every query needs from the session it is given: tables, shared scratch space, shipped code."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

PACKAGE_DIR = os.path.dirname(os.path.abspath(__file__))


def load(spark: SparkSession, sf_dir: str, table: str, *columns: str) -> DataFrame:
    """One table of a data folder, pruned to ``columns`` when given."""
    df = spark.read.parquet(f"{sf_dir}/{table}.parquet")
    return df.select(*columns) if columns else df


def scratch_root(spark: SparkSession) -> str:
    """The shared folder named by ``spark.checkpoint.dir``; a temporary one only where that is unset and all runs in one process."""
    root = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not root:
        if not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir must name a folder that the driver and all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="curvewright-")
    if spark.sparkContext.getCheckpointDir() is None:
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def scratch_path(spark: SparkSession, label: str) -> str:
    return f"{scratch_root(spark)}/curvewright/{label}-{uuid.uuid4().hex}"


#: Paths of the scratch tables written inside each :func:`settled` that is under way, the innermost last.
_written: list[list[str]] = []


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Writes ``df`` as Parquet under the shared scratch folder and reads it back.

    This cuts lineage: whoever reads the result again reads files that every executor
    can reach, so a lost executor costs a re-read and never a recomputation.
    """
    path = scratch_path(df.sparkSession, label)
    df.write.mode("overwrite").option("compression", "zstd").parquet(path)
    if _written:
        _written[-1].append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def settled(spark: SparkSession, make: Callable[[], DataFrame], label: str) -> DataFrame:
    """What ``make`` returns, materialized; the scratch tables that were written on the way are deleted."""
    _written.append([])
    try:
        out = materialize(make(), label)
    finally:
        paths = _written.pop()
    for path in paths[:-1]:
        discard(spark, path)
    if _written:
        _written[-1].append(paths[-1])
    return out


def discard(spark: SparkSession, path: str) -> None:
    """Deletes a scratch folder through Hadoop's file system, whatever store it is in."""
    jvm = spark.sparkContext._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def ship(spark: SparkSession) -> None:
    """Sends this package's modules to the executors, once for each application."""
    context = spark.sparkContext
    if getattr(context, "_curvewright_shipped", False):
        return
    archive = os.path.join(tempfile.mkdtemp(prefix="curvewright-code-"), "curvewright.zip")
    with zipfile.ZipFile(archive, "w") as out:
        for folder, _, names in os.walk(PACKAGE_DIR):
            for name in sorted(names):
                if name.endswith(".py"):
                    path = os.path.join(folder, name)
                    out.write(path, os.path.relpath(path, os.path.dirname(PACKAGE_DIR)))
    context.addPyFile(archive)
    context._curvewright_shipped = True
