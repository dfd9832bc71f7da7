"""Versioned state on a shared store: a version's new files are written, then a manifest moves.

Tables are layered: a commit writes the layer of rows that changed, and a base only where
layers were merged; all versions share what they have in common. Commits carry a batch id;
committing a batch again is a no-op, so replays after a failure don't apply twice. Files go
through Spark and the Hadoop file system, never a local path.
"""

from __future__ import annotations

import json
import uuid

from pyspark.sql import DataFrame, SparkSession

from .incremental import KEYS, SCHEMAS, Index, Layered, State


class SharedFolder:
    """Small named files of a folder, through the Hadoop file system; a swap replaces a file in one step."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self._path = spark._jvm.org.apache.hadoop.fs.Path
        self._fs = self._path(self.root).getFileSystem(spark._jsc.hadoopConfiguration())

    def read(self, name: str) -> str | None:
        at = self._path(f"{self.root}/{name}")
        if not self._fs.exists(at):
            return None
        stream = self._fs.open(at)
        try:
            return bytes(stream.readAllBytes()).decode()
        finally:
            stream.close()

    def swap(self, name: str, text: str) -> None:
        new, at = self._path(f"{self.root}/{name}.new"), self._path(f"{self.root}/{name}")
        out = self._fs.create(new, True)
        out.write(bytearray(text.encode()))
        out.close()
        context = self.spark._jvm.org.apache.hadoop.fs.FileContext.getFileContext(self._path(self.root).toUri(), self.spark._jsc.hadoopConfiguration())
        overwrite = self.spark._jvm.org.apache.hadoop.fs.Options.Rename.OVERWRITE
        array = self.spark.sparkContext._gateway.new_array(self.spark._jvm.org.apache.hadoop.fs.Options.Rename, 1)
        array[0] = overwrite
        context.rename(new, at, array)

    def folders(self, name: str) -> list[str]:
        """Names of the folders in one of this folder's."""
        return [s.getPath().getName() for s in self._fs.listStatus(self._path(f"{self.root}/{name}")) if s.isDirectory()]

    def delete(self, name: str) -> None:
        self._fs.delete(self._path(f"{self.root}/{name}"), True)


class StateStore:
    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.root = spark, root.rstrip("/")
        self._files = SharedFolder(spark, root)

    def _manifest(self) -> dict:
        return json.loads(self._files.read("CURRENT") or '{"version": 0, "batch": -1, "tables": {}, "index": null, "before": []}')

    def pointer(self) -> dict:
        now = self._manifest()
        return {"version": now["version"], "batch": now["batch"]}

    def _table(self, name: str, files: dict) -> Layered:
        def at(part: str, schema: str) -> DataFrame | None:
            if not files[part]:
                return None
            frame = self.spark.read.schema(schema).parquet(f"{self.root}/{files[part]}")
            frame._neardup_path = f"{self.root}/{files[part]}"  # type: ignore[attr-defined]
            return frame

        key = f"{KEYS[name]} long"
        return Layered(name, at("base", SCHEMAS[name]), at("delta", SCHEMAS[name]), at("keys", key), files["base"], files["bytes"])

    def load(self) -> State:
        now = self._manifest()
        if not now["version"]:
            return State.empty(self.spark)
        index = now["index"] and Index(self._table("postings", now["index"]["postings"]), now["index"]["heavy"], now["index"]["mark"])
        return State(**{t: self._table(t, files) for t, files in now["tables"].items()}, index=index, spark=self.spark)

    def _write(self, table: Layered) -> dict:
        by = "place" if table.name == "postings" else None

        def put(df: DataFrame | None, part: str) -> str | None:
            if df is None:
                return None
            name = f"{table.name}-{part}-{uuid.uuid4().hex}"
            w = df.write
            (w.partitionBy(by) if by and part != "keys" else w).parquet(f"{self.root}/{name}")
            return name

        return {"bytes": table.bytes, "base": table.stored or put(table.base, "base"), "delta": put(table.delta, "delta"), "keys": put(table.keys, "keys")}

    def commit(self, state: State, batch_id: int) -> bool:
        """Write a version and move the manifest; False if the batch was committed before."""
        now = self._manifest()
        if batch_id <= now["batch"]:
            return False
        tables = {t: self._write(x) for t, x in state.tables.items()}
        index = state.index and {"postings": self._write(state.index.postings), "heavy": state.index.heavy, "mark": state.index.mark}
        files = [f for x in [*tables.values(), *([index["postings"]] if index else [])] for f in (x["base"], x["delta"], x["keys"]) if f]
        held = [f for x in [*now["tables"].values(), *([now["index"]["postings"]] if now["index"] else [])] for f in (x["base"], x["delta"], x["keys"]) if f]
        self._files.swap("CURRENT", json.dumps({"version": now["version"] + 1, "batch": batch_id, "tables": tables, "index": index, "before": held}))
        # Readers of the last version may go on; what only the one before it used goes.
        for name in set(now["before"]) - set(files) - set(held):
            self._files.delete(name)
        return True
