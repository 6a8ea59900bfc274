"""Session helpers: a session for local use, shared scratch space, shipping the package to executors."""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Iterator
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession

_shipped: set[str] = set()


def local_session(cpus: int = 8, app: str = "bipartia") -> SparkSession:
    """A local session for tests and the benchmark; a session that already runs is returned unchanged."""
    active = SparkSession.getActiveSession()
    if active is not None:
        return active
    spark = (
        SparkSession.builder.master(f"local[{cpus}]")
        .appName(app)
        .config("spark.sql.shuffle.partitions", str(cpus))
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false")
        .config("spark.driver.memory", "8g")
        .getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    return spark


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share.

    ``spark.checkpoint.dir`` names it on a cluster. Only where that is unset, as in tests, a temporary folder is
    made and set as the checkpoint folder of this application.
    """
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not named:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        named = tempfile.mkdtemp(prefix="bipartia-")
        sc.setCheckpointDir(named)
    return named.rstrip("/")


def scratch_path(spark: SparkSession, label: str) -> str:
    """A new path in this application's part of the shared folder."""
    return f"{shared_dir(spark)}/{spark.sparkContext.applicationId}/{label}-{uuid.uuid4().hex}"


def cut(df: DataFrame, label: str = "t", folder: str | None = None) -> DataFrame:
    """Write ``df`` to a Parquet table in the shared folder (below ``folder`` if given) and read it back.

    Cuts the lineage: a lost executor costs its running tasks only, and what was measured on a table (counts, prefix
    sums) holds for the rows that are read later, even where the plan above would give another order on a rerun.
    """
    spark = df.sparkSession
    path = f"{folder}/{label}-{uuid.uuid4().hex}" if folder else scratch_path(spark, label)
    df.write.parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def delete(spark: SparkSession, path: str) -> None:
    """Delete a folder of any file system that Spark knows."""
    at = spark._jvm.org.apache.hadoop.fs.Path(path)
    at.getFileSystem(spark._jsc.hadoopConfiguration()).delete(at, True)


@contextmanager
def workspace(spark: SparkSession, label: str) -> Iterator[Callable[[DataFrame, str], DataFrame]]:
    """A :func:`cut` whose tables are deleted when the block ends; what the block returns must be stored elsewhere."""
    folder = scratch_path(spark, label)
    try:
        yield lambda df, name="t": cut(df, name, folder)
    finally:
        delete(spark, folder)


def frame_of(**columns: list):
    """A pandas frame whose columns hold Python values as they are, lists and empty columns included."""
    import pandas as pd

    return pd.DataFrame({k: pd.Series(v, dtype=object) for k, v in columns.items()})


def drop_scratch(spark: SparkSession) -> None:
    """Delete the tables that :func:`cut` wrote for this application; results read from them must be stored before."""
    delete(spark, f"{shared_dir(spark)}/{spark.sparkContext.applicationId}")


def ship_package(spark: SparkSession) -> None:
    """Give the executors this package, once per application; needed where the repository isn't on their path."""
    sc = spark.sparkContext
    if sc.applicationId in _shipped:
        return
    root = os.path.dirname(os.path.abspath(__file__))
    fd, name = tempfile.mkstemp(prefix="bipartia-", suffix=".zip")
    os.close(fd)
    with zipfile.ZipFile(name, "w") as z:
        for folder, _, files in os.walk(root):
            for f in files:
                if f.endswith(".py"):
                    full = os.path.join(folder, f)
                    z.write(full, os.path.relpath(full, os.path.dirname(root)))
    sc.addPyFile(name)
    _shipped.add(sc.applicationId)
