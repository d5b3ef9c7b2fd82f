"""Session helpers: written intermediate tables in the shared folder, and column checks.

Intermediate results that are used more than once, or that cut the lineage of a loop, are
written as Parquet below ``spark.checkpoint.dir`` (shared by all executors of a cluster), so a
lost executor costs a re-read and not a recomputation of the loop. Where the setting is absent
(tests in local mode) one temporary folder of the driver stands in for it.
"""

from __future__ import annotations

import atexit
import os
import tempfile
import uuid
import zipfile
from collections.abc import Callable, Sequence
from pathlib import Path

from pyspark.sql import DataFrame, SparkSession

_OWN_DIR: str | None = None
_WRITTEN: list[tuple[SparkSession, str]] = []


def shared_dir(spark: SparkSession) -> str:
    """The folder for intermediate tables: the cluster's own, else a local one for tests."""
    global _OWN_DIR
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    master = spark.sparkContext.master
    if not (master == "local" or master.startswith("local[")):
        raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
    if _OWN_DIR is None:
        _OWN_DIR = "file://" + tempfile.mkdtemp(prefix="stackline-")
    return _OWN_DIR


def fresh_path(spark: SparkSession, label: str) -> str:
    path = f"{shared_dir(spark)}/stackline/{label}-{uuid.uuid4().hex}"
    _WRITTEN.append((spark, path))
    return path


def materialize(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends at the files."""
    spark = df.sparkSession
    path = fresh_path(spark, label)
    df.write.mode("overwrite").option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


class Parts:
    """A written table that grows by whole parts: what is there is never written again."""

    def __init__(self, spark: SparkSession, label: str) -> None:
        self.spark, self.label, self.paths, self.schema = spark, label, [], None

    def add(self, df: DataFrame) -> DataFrame:
        """Write a further part and read it back, alone."""
        path = fresh_path(self.spark, self.label)
        df.write.mode("overwrite").option("compression", "zstd").parquet(path)
        self.paths.append(path)
        self.schema = df.schema
        return self.spark.read.schema(df.schema).parquet(path)

    def all(self) -> DataFrame:
        return self.spark.read.schema(self.schema).parquet(*self.paths)


_FORGET: list[Callable[[], None]] = []


def on_release(forget: Callable[[], None]) -> None:
    """Have ``forget`` called when tables are deleted: for caches of frames that read them."""
    _FORGET.append(forget)


def release(spark: SparkSession) -> int:
    """Delete every intermediate table written so far, and forget what is kept of them; call when their readers are done."""
    for forget in _FORGET:
        forget()
    gone = 0
    keep = []
    for owner, path in _WRITTEN:
        if owner is not spark:
            keep.append((owner, path))
            continue
        jvm = spark.sparkContext._jvm
        target = jvm.org.apache.hadoop.fs.Path(path)
        fs = target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        gone += bool(fs.delete(target, True))
    _WRITTEN[:] = keep
    return gone


@atexit.register
def _clean() -> None:
    import shutil

    if _OWN_DIR is not None:
        shutil.rmtree(_OWN_DIR.removeprefix("file://"), ignore_errors=True)


_SHIPPED: set[str] = set()


def ship(spark: SparkSession) -> None:
    """Send this package to the executors' Python, unless they find it by the path or folder they start with."""
    root = Path(__file__).resolve().parents[1]
    found = {Path(p).resolve() for p in os.environ.get("PYTHONPATH", "").split(os.pathsep) if p} | {Path.cwd().resolve()}
    app = spark.sparkContext.applicationId
    if root in found or app in _SHIPPED:
        return
    folder = tempfile.mkdtemp(prefix="stackline-package-")  # stays while the driver serves it
    archive = f"{folder}/stackline_package.zip"
    with zipfile.ZipFile(archive, "w") as z:
        for f in sorted((root / "stackline").rglob("*.py")):
            z.write(f, str(f.relative_to(root)))
    spark.sparkContext.addPyFile(archive)
    _SHIPPED.add(app)


def require_columns(df: DataFrame, names: Sequence[str]) -> DataFrame:
    missing = [n for n in names if n not in df.columns]
    if missing:
        raise ValueError(f"missing columns {missing}; the frame has {df.columns}")
    return df


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
