"""What every operator needs from the session: the shared folder, shipped code, safe column names."""

from __future__ import annotations

import atexit
import os
import shutil
import tempfile
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def use_shared_folder(spark: SparkSession) -> None:
    """Point checkpoints at the folder the cluster names; a local one only where none is set (tests)."""
    sc = spark.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        folder = sc.getConf().get("spark.checkpoint.dir")
        if not folder:
            folder = f"{tempfile.gettempdir()}/skyfront-checkpoints-{os.getpid()}"
            atexit.register(shutil.rmtree, folder, ignore_errors=True)
        sc.setCheckpointDir(folder)


def cut(df: DataFrame) -> DataFrame:
    """Compute once, write to the shared folder, read from there: survives lost executors."""
    use_shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


@contextmanager
def brief_shuffles(spark: SparkSession) -> Iterator[None]:
    """Within it the shuffle files of each execution go when that has ended, not when the driver happens to collect its garbage.

    For long rows of :func:`cut`: what was cut is read from the shared folder, its shuffles are not asked again.
    """
    name = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
    before = spark.conf.get(name, None)
    spark.conf.set(name, "true")
    try:
        yield
    finally:
        if before is None:
            spark.conf.unset(name)
        else:
            spark.conf.set(name, before)


def forget(spark: SparkSession, path: str) -> None:
    """Delete a folder that nothing reads any more, in whatever store it lies."""
    jvm = spark._jvm
    where = jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def make_folder(spark: SparkSession, path: str) -> None:
    """An empty folder, in whatever store it is to lie."""
    where = spark._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).mkdirs(where)


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once per context, so Python workers can import it anywhere."""
    sc = spark.sparkContext
    if getattr(sc, "_skyfront_shipped", False):
        return
    root = Path(__file__).resolve().parent
    target = Path(tempfile.mkdtemp(prefix="skyfront-")) / "skyfront_code.zip"
    atexit.register(shutil.rmtree, target.parent, ignore_errors=True)  # executors may fetch it until the end
    with zipfile.ZipFile(target, "w", zipfile.ZIP_DEFLATED) as z:
        for f in sorted(root.rglob("*.py")):
            z.write(f, f"{root.name}/{f.relative_to(root)}")
    sc.addPyFile(str(target))
    sc._skyfront_shipped = True


def c(name: str) -> Column:
    """A column by its literal name, dots and all."""
    return F.col("`" + name.replace("`", "``") + "`")


def free_name(df: DataFrame, name: str) -> str:
    """``name``, or a longer one that no column of ``df`` has, whatever its case."""
    taken = {x.lower() for x in df.columns}
    while name.lower() in taken:
        name += "_"
    return name


def without(df: DataFrame, reserved: list[str]) -> list[Column]:
    """The columns of ``df`` whose names do not clash (whatever their case) with ``reserved``."""
    taken = {r.lower() for r in reserved}
    return [c(x) for x in df.columns if x.lower() not in taken]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")
