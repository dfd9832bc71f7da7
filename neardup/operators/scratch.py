"""Lineage cuts that survive lost executors.

Iterative operators write each round as Parquet below the shared folder named by
``spark.checkpoint.dir`` and read it back. Local checkpoints are never used: their
blocks have one copy and go with their executor. Where the setting is absent, a session
whose executors run on this machine (unit tests, notebooks) gets one temporary folder;
on a cluster, where executors wouldn't see such a folder, it is an error.
"""

from __future__ import annotations

import atexit
import gc
import itertools
import re
import tempfile
import uuid
from collections.abc import Callable
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession

_OWN: dict[str, str] = {}


def shared_folder(spark: SparkSession) -> str:
    """The session's shared scratch folder as a URI or path."""
    named = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not re.match(r"local(\[|$)", spark.sparkContext.master):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        _OWN[app] = tempfile.mkdtemp(prefix="neardup-")
        atexit.register(__import__("shutil").rmtree, _OWN[app], True)
    return _OWN[app]


def together(*steps: Callable[[], object]) -> list:
    """Results of independent steps, whose jobs the session runs side by side; the first error is raised."""
    with ThreadPoolExecutor(len(steps)) as pool:
        return [f.result() for f in [pool.submit(step) for step in steps]]


class Scratch:
    """One operator call's folder; ``cut`` writes and rereads, ``drop`` frees early."""

    def __init__(self, spark: SparkSession, label: str):
        self.spark = spark
        self.root = f"{shared_folder(spark)}/{label}-{uuid.uuid4().hex}"
        self._steps = itertools.count(1)
        atexit.register(self._quietly_remove)

    def path(self, name: str) -> str:
        return f"{self.root}/{next(self._steps):04d}-{name}"

    def cut(self, df: DataFrame, name: str = "cut", partition_by: str | None = None) -> DataFrame:
        """Write ``df`` once, return a scan of what was written; ``partition_by`` gives folders that scans can prune."""
        where = self.path(name)
        w = df.write
        (w.partitionBy(partition_by) if partition_by else w).parquet(where)
        out = self.spark.read.schema(df.schema).parquet(where)
        out._neardup_path = where  # type: ignore[attr-defined]
        return out

    def again(self, frame: DataFrame) -> DataFrame:
        """A second scan of what ``cut`` wrote, for the other side of a join with itself."""
        return self.spark.read.schema(frame.schema).parquet(frame._neardup_path)

    def size(self, frame: DataFrame) -> int:
        """Bytes of the files behind a frame made by ``cut``."""
        path = self.spark._jvm.org.apache.hadoop.fs.Path(frame._neardup_path)
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()).getContentSummary(path).getLength()

    def tidy(self) -> None:
        """Let Spark's cleaner remove shuffle files of finished steps, which it does when the driver collects garbage."""
        gc.collect()
        self.spark._jvm.System.gc()

    def drop(self, *frames: DataFrame | None) -> None:
        """Delete the files behind frames made by ``cut``; their readers must be done."""
        for frame in frames:
            if frame is not None and getattr(frame, "_neardup_path", None):
                self._delete(frame._neardup_path)

    def close(self) -> None:
        """Delete everything this call wrote, at once rather than when the interpreter ends."""
        atexit.unregister(self._quietly_remove)
        self._delete(self.root)

    def _delete(self, where: str) -> None:
        jvm = self.spark._jvm
        path = jvm.org.apache.hadoop.fs.Path(where)
        path.getFileSystem(self.spark._jsc.hadoopConfiguration()).delete(path, True)

    def _quietly_remove(self) -> None:
        # The session may have been stopped before the interpreter ends; then the
        # cluster's own clean-up of the checkpoint folder applies.
        try:
            if self.spark.sparkContext._jsc is not None:
                self._delete(self.root)
        except Exception:  # noqa: BLE001
            return
