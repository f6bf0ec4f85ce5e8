"""Session helpers shared by every module: shared-folder tables, lineage cuts, package shipping."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import uuid
import zipfile
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

_ROOT = os.path.dirname(os.path.abspath(__file__))


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """One of the given Parquet tables; the path may be any that Spark's readers open."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder every executor sees: ``spark.checkpoint.dir``.

    Only a session without that setting (tests on one machine) gets a temporary folder of its own.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if master != "local" and not master.startswith("local["):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    path = getattr(spark.sparkContext, "_roadstate_shared", None)
    if path is None:
        path = tempfile.mkdtemp(prefix="roadstate-shared-")
        atexit.register(shutil.rmtree, path, ignore_errors=True)
        spark.sparkContext._roadstate_shared = path
    return path


def materialize(df: DataFrame, label: str = "table") -> DataFrame:
    """Write ``df`` to the shared folder as Parquet and return a reader of it.

    Cuts the lineage: what follows reads the written files, which survive a lost executor.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark)}/roadstate/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def merged(left: DataFrame, right: DataFrame, on, how: str = "inner") -> DataFrame:
    """An equi-join that is always sorted and merged, never broadcast.

    For sides that grow with the table: their Parquet files look small next to the rows they hold, and a broadcast is built
    in the driver.
    """
    return left.join(right.hint("merge"), on, how)


def slices(batches: Iterator[pa.RecordBatch], rows: int = 256) -> Iterator[pa.RecordBatch]:
    """Arrow batches in pieces of some rows, so that what a Python worker makes of a piece stays small."""
    for b in batches:
        for i in range(0, b.num_rows, rows):
            yield b.slice(i, rows)


def ship(spark: SparkSession) -> None:
    """Give the executors this package, once per application, so that they can import it."""
    context = spark.sparkContext
    if getattr(context, "_roadstate_shipped", False):
        return
    folder = tempfile.mkdtemp(prefix="roadstate-ship-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    target = os.path.join(folder, "roadstate_package.zip")
    with zipfile.ZipFile(target, "w") as z:
        for top, _, names in os.walk(_ROOT):
            for name in names:
                if name.endswith(".py"):
                    full = os.path.join(top, name)
                    z.write(full, os.path.join("roadstate", os.path.relpath(full, _ROOT)))
    context.addPyFile(target)
    context._roadstate_shipped = True


def get_spark(cores: int | str = "*", app: str = "roadstate") -> SparkSession:
    """A local session with the settings the engine expects (UTC, AQE, Arrow)."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .appName(app)
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.sql.adaptive.enabled", "true")
        .config("spark.sql.execution.arrow.pyspark.enabled", "true")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )
