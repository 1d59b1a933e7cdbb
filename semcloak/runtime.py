"""Session helpers: shared scratch tables, shipping the package, local sessions for tests.

Nothing here changes a setting that is fixed when a session starts.
"""

from __future__ import annotations

import os
import tempfile
import uuid
import zipfile
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_PACKAGE = Path(__file__).resolve().parent
_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Make this package importable by the executors' Python workers, once per application."""
    sc = spark.sparkContext
    if sc.applicationId in _SHIPPED:
        return
    path = os.path.join(tempfile.mkdtemp(), "semcloak_pkg.zip")
    with zipfile.ZipFile(path, "w") as z:
        for f in sorted(_PACKAGE.rglob("*.py")):
            z.write(f, f.relative_to(_PACKAGE.parent))
    sc.addPyFile(path)
    _SHIPPED.add(sc.applicationId)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir.

    Where the setting is absent, a local session gets a folder of its own; a cluster without it is refused, since a machine-local
    folder would lose or split what executors write.
    """
    sc = spark.sparkContext
    where = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir", None)
    if where is None:
        set_by_user = sc._jsc.sc().getCheckpointDir()
        if set_by_user.isDefined():
            return set_by_user.get()
        if not sc.master.startswith("local"):
            raise RuntimeError("spark.checkpoint.dir names no folder that driver and executors share")
        where = tempfile.mkdtemp(prefix="semcloak-shared-")
        sc.setCheckpointDir(where)
    return where


def _scratch(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/semcloak/{spark.sparkContext.applicationId}"


def release(spark: SparkSession) -> None:
    """Delete all scratch tables of this application. Results that were not written elsewhere cannot be read afterwards."""
    path = spark._jvm.org.apache.hadoop.fs.Path(_scratch(spark))
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def write_table(df: DataFrame, label: str) -> str:
    """Write ``df`` as Parquet under a fresh name in the shared folder and return its path."""
    path = f"{_scratch(df.sparkSession)}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return path


def materialise(df: DataFrame, label: str = "table") -> DataFrame:
    """Cut the lineage by a written table: survives lost executors, is computed once and has real sizes."""
    schema = df.schema
    path = write_table(df, label)
    out = df.sparkSession.read.schema(schema).parquet(path)
    out._written_at = path
    return out


def drop(*tables: DataFrame) -> None:
    """Delete materialised tables that no result still to be computed reads."""
    for t in tables:
        path = t.__dict__.pop("_written_at", None)
        if path:
            jvm = t.sparkSession._jvm
            p = jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(t.sparkSession._jsc.hadoopConfiguration()).delete(p, True)


def local_session(cores: str = "4", app: str = "semcloak") -> SparkSession:
    """A small local session, as tests and the bench use it."""
    return (
        SparkSession.builder.master(f"local[{cores}]")
        .appName(app)
        .config("spark.sql.shuffle.partitions", "8")
        .config("spark.sql.session.timeZone", "UTC")
        .config("spark.ui.enabled", "false")
        .config("spark.driver.memory", os.environ.get("SEMCLOAK_DRIVER_MEMORY", "8g"))
        .getOrCreate()
    )
