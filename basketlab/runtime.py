"""Session plumbing shared by every module: shipping code, staged tables, scoped settings.

Nothing here changes a setting that is fixed when a session starts.
"""

from __future__ import annotations

import atexit
import gc
import os
import shutil
import tempfile
import time
import uuid
import zipfile
from collections.abc import Iterator
from contextlib import contextmanager
from pathlib import Path

from py4j.protocol import Py4JJavaError
from pyspark.sql import DataFrame, SparkSession

PACKAGE = Path(__file__).resolve().parent
_shipped: dict[str, str] = {}


def ship(spark: SparkSession) -> None:
    """Send this package to the executors once per application."""
    app = spark.sparkContext.applicationId
    if app in _shipped:
        return
    folder = tempfile.mkdtemp(prefix="basketlab-ship-")
    atexit.register(shutil.rmtree, folder, ignore_errors=True)
    archive = os.path.join(folder, "basketlab_code.zip")
    with zipfile.ZipFile(archive, "w") as z:
        for p in sorted(PACKAGE.rglob("*.py")):
            z.write(p, Path(PACKAGE.name) / p.relative_to(PACKAGE))
    spark.sparkContext.addPyFile(archive)
    _shipped[app] = archive


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or one of our own on a local master."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if found:
        return found.rstrip("/")
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that driver and executors share")
    own = tempfile.mkdtemp(prefix="basketlab-shared-")
    atexit.register(shutil.rmtree, own, ignore_errors=True)
    spark.sparkContext.setCheckpointDir(own)
    return spark.sparkContext.getCheckpointDir().rstrip("/")


@contextmanager
def settings(spark: SparkSession, **values: object) -> Iterator[None]:
    """Set runtime SQL settings (dots written as __) and put the old values back."""
    keys = {k.replace("__", "."): str(v) for k, v in values.items()}
    before = {k: spark.conf.get(k, None) for k in keys}
    for k, v in keys.items():
        spark.conf.set(k, v)
    try:
        yield
    finally:
        for k, v in before.items():
            spark.conf.unset(k) if v is None else spark.conf.set(k, v)


@contextmanager
def measured(spark: SparkSession, into: object) -> Iterator[None]:
    """Fill seconds, read and shuffled of `into` from the jobs that run inside."""
    sc, group, name = spark.sparkContext, f"measured-{uuid.uuid4().hex}", "spark.jobGroup.id"
    before, began = sc.getLocalProperty(name), time.time()
    sc.setLocalProperty(name, group)
    try:
        yield
    finally:
        sc.setLocalProperty(name, before)
    into.seconds = round(time.time() - began, 3)
    tracker, store = sc.statusTracker(), sc._jsc.sc().statusStore()
    for job in tracker.getJobIdsForGroup(group):
        info = tracker.getJobInfo(job)
        for stage in info.stageIds if info else ():
            try:
                x = store.lastStageAttempt(stage)
            except Py4JJavaError:  # a skipped stage, or one that the store no longer keeps
                continue
            into.read += x.inputBytes()
            into.shuffled += x.shuffleWriteBytes()


def delete(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    p = jvm.org.apache.hadoop.fs.Path(path)
    p.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(p, True)


_standing: dict[str, Folder] = {}


@contextmanager
def scratch() -> Iterator[None]:
    """Delete at the end what was staged inside and still stands, but for lasting stages."""
    before = set(_standing)
    try:
        yield
    finally:
        for path in set(_standing) - before:
            if not _standing[path].lasting:
                _standing[path].drop()


@atexit.register
def sweep() -> None:
    """Results that queries handed out stay until the process ends."""
    for s in list(_standing.values()):
        try:
            s.drop()
        except Exception:  # the session may have stopped before
            _standing.clear()


class Folder:
    """A new folder in the shared one, deleted by drop() or, at the latest, when the process ends."""

    def __init__(self, spark: SparkSession, label: str, lasting: bool = False) -> None:
        self.spark, self.lasting = spark, lasting
        self.path = f"{shared_dir(spark)}/basketlab-{label}-{uuid.uuid4().hex}"
        _standing[self.path] = self

    def drop(self) -> None:
        _standing.pop(self.path, None)
        delete(self.spark, self.path)


class Stage(Folder):
    """A table written to the shared folder; its lineage starts at its files."""

    def __init__(self, spark: SparkSession, df: DataFrame, label: str, arrow_rows: int | None = None, lasting: bool = False) -> None:
        super().__init__(spark, label, lasting)
        extra = {} if arrow_rows is None else {"spark__sql__execution__arrow__maxRecordsPerBatch": arrow_rows}
        with settings(spark, **extra):
            df.write.parquet(self.path)
        self.df = spark.read.schema(df.schema).parquet(self.path)


def release(spark: SparkSession) -> None:
    """Let Spark's cleaner delete the shuffle files of plans that nothing refers to any more.

    The event queue keeps the last finished query alive until another one ends, hence the empty one.
    """
    gc.collect()
    spark.range(1).count()
    spark.sparkContext._jvm.System.gc()
    time.sleep(0.3)
