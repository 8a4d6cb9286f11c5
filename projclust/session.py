"""Session helpers: shared folder, written intermediate tables, shipping the package.

Nothing here changes a setting that is fixed at session start.
"""

from __future__ import annotations

import atexit
import os
import tempfile
import threading
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_ROOT = Path(__file__).resolve().parent
_DROP_SHUFFLES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_LOCK = threading.Lock()
_BATCH_BYTES = "spark.sql.execution.arrow.maxBytesPerBatch"
_SET: dict[tuple[str, str], tuple[int, str | None]] = {}
_OWN_DIRS: dict[str, str] = {}
_SHIPPED: set[str] = set()
_WRITTEN: list[tuple[SparkSession, str]] = []
_TABLES: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """Folder that the driver and all executors share: ``spark.checkpoint.dir``.

    Only a local session without that setting gets a temporary folder (there,
    driver and executors are one process); a cluster without it is an error.
    """
    sc = spark.sparkContext
    named = sc.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    key = sc.applicationId
    if key not in _OWN_DIRS:
        if not sc.master.startswith("local") or sc.master.startswith("local-cluster"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        _OWN_DIRS[key] = "file://" + tempfile.mkdtemp(prefix="projclust-")
        sc.setCheckpointDir(_OWN_DIRS[key])
    return _OWN_DIRS[key]


def new_shared_path(spark: SparkSession, name: str) -> str:
    """A fresh path below the shared folder, removed when the process ends."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex[:12]}"
    _WRITTEN.append((spark, path))
    return path


@contextmanager
def setting(spark: SparkSession, name: str, value: str) -> Iterator[None]:
    """A setting while something runs. It may run in several threads: the first sets it,
    the last puts back what was there."""
    key = (spark.sparkContext.applicationId, name)
    with _LOCK:
        users, before = _SET.get(key) or (0, spark.conf.get(name, None))
        _SET[key] = users + 1, before
        spark.conf.set(name, value)
    try:
        yield
    finally:
        with _LOCK:
            users, before = _SET.pop(key)
            if users > 1:
                _SET[key] = users - 1, before
            elif before is None:
                spark.conf.unset(name)
            else:
                spark.conf.set(name, before)


def numbers_only(spark: SparkSession):
    """For scans of plain numbers, whose batches the number of rows bounds: Spark otherwise
    adds up the sizes of all columns for each row to bound a batch's bytes."""
    return setting(spark, _BATCH_BYTES, str(2**31 - 1))


def written(df: DataFrame, name: str, dictionary: bool = True) -> DataFrame:
    """Cut lineage: write ``df`` as Parquet in the shared folder and read it back.

    The table survives the loss of any executor, unlike a local checkpoint. Once it is
    written, nothing needs the shuffle files of its plan, so Spark is told to drop them.
    Without ``dictionary`` no codes are tried, which columns of distinct numbers don't need.
    """
    spark = df.sparkSession
    path = new_shared_path(spark, name)
    with setting(spark, _DROP_SHUFFLES, "true"):
        df.write.option("parquet.enable.dictionary", str(dictionary).lower()).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def new_table_name(spark: SparkSession, name: str) -> str:
    """A fresh name for a bucketed table in the warehouse, dropped when the process ends."""
    table = f"{name}_{uuid.uuid4().hex[:12]}"
    _TABLES.append((spark, table))
    return table


def _clean() -> None:
    for spark, table in _TABLES:
        try:
            spark.sql(f"DROP TABLE IF EXISTS {table}")
        except Exception:  # the session is gone: nothing left to do at exit
            break
    for spark, path in _WRITTEN:
        try:
            jvm = spark.sparkContext._jvm
            p = jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)
        except Exception:  # the session is gone: nothing left to do at exit
            return


atexit.register(_clean)


def ship_package(spark: SparkSession) -> None:
    """Make this package importable in Python workers that lack it on their path."""
    sc = spark.sparkContext
    here = str(_ROOT.parent)
    if sc.applicationId in _SHIPPED:
        return
    _SHIPPED.add(sc.applicationId)
    if here in os.environ.get("PYTHONPATH", "").split(os.pathsep):
        return
    target = os.path.join(tempfile.mkdtemp(prefix="projclust-zip-"), "projclust.zip")
    with zipfile.ZipFile(target, "w") as z:
        for p in sorted(_ROOT.rglob("*.py")):
            z.write(p, p.relative_to(_ROOT.parent))
    sc.addPyFile(target)


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """Table ``name`` of a data folder."""
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
