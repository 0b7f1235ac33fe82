"""Leaf files and their manifest: immutable generations, an atomic commit, and recovery.

A layout's folder holds data files by generation and leaf, counts of each batch, flushed query
counters, and numbered manifests. A manifest lists every leaf's files, so planning never lists
folders. A commit creates the next number exclusively, so of two writers one fails and plans
anew; readers of an older version keep its files until ``vacuum``. All of it goes through Hadoop's
file systems, as Spark's own files do.
"""

from __future__ import annotations

import json
import threading
import uuid

from pyspark.sql import DataFrame, SparkSession


_COMMITS = threading.Lock()


class Conflict(Exception):
    """Another writer committed first."""


class Files:
    """A few operations on any file system that Spark can reach."""

    def __init__(self, spark: SparkSession, root: str):
        jvm = spark._jvm
        self.path = jvm.org.apache.hadoop.fs.Path
        self.root = root.rstrip("/")
        self.fs = self.path(self.root).getFileSystem(spark._jsc.hadoopConfiguration())
        self.jvm, self.gateway = jvm, spark.sparkContext._gateway
        self.context = jvm.org.apache.hadoop.fs.FileContext.getFileContext(self.path(self.root).toUri(), spark._jsc.hadoopConfiguration())

    def list(self, sub: str) -> list[tuple[str, int]]:
        """Names and sizes in a folder; none if it doesn't exist."""
        p = self.path(f"{self.root}/{sub}")
        return [(s.getPath().getName(), s.getLen()) for s in self.fs.listStatus(p)] if self.fs.exists(p) else []

    def create(self, sub: str, text: str) -> bool:
        """Write a new file whole; False if it exists already.

        The text goes to a file of its own, whose renaming is the only step that counts: it fails if
        the name is taken, as for Spark's own streaming metadata. A writer that dies before leaves
        nothing that hinders others. Local file systems test and rename in two steps, so
        writers of one process also take turns.
        """
        part, final = self.path(f"{self.root}/{sub}.{uuid.uuid4().hex}.part"), self.path(f"{self.root}/{sub}")
        out = self.fs.create(part, True)
        out.write(bytearray(text.encode()))
        out.close()
        kind = getattr(self.jvm.org.apache.hadoop.fs, "Options$Rename")
        how = self.gateway.new_array(kind, 1)
        how[0] = kind.NONE
        try:
            with _COMMITS:
                self.context.rename(part, final, how)
        except Exception as e:
            self.fs.delete(part, False)
            if "AlreadyExists" in str(e) or "already exists" in str(e):
                return False
            raise
        return True

    def read(self, sub: str) -> str:
        stream = self.fs.open(self.path(f"{self.root}/{sub}"))
        try:
            return bytes(self.jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode()
        finally:
            stream.close()

    def delete(self, sub: str) -> None:
        self.fs.delete(self.path(f"{self.root}/{sub}"), True)


class Store:
    """One layout's folder."""

    def __init__(self, spark: SparkSession, root: str):
        self.spark, self.files, self.root = spark, Files(spark, root), root.rstrip("/")

    def versions(self) -> list[int]:
        return sorted(int(n[9:-5]) for n, _ in self.files.list("manifests") if n.startswith("manifest-") and n.endswith(".json"))

    def load(self, version: int | None = None) -> dict:
        version = self.versions()[-1] if version is None else version
        return json.loads(self.files.read(f"manifests/manifest-{version}.json"))

    def commit(self, manifest: dict) -> dict:
        """Make the manifest the next version; Conflict if someone else's is."""
        manifest = manifest | {"version": manifest["version"] + 1}
        if not self.files.create(f"manifests/manifest-{manifest['version']}.json", json.dumps(manifest)):
            raise Conflict(manifest["version"])
        return manifest

    def write_leaves(self, routed: DataFrame, partitions: int) -> dict[int, list[tuple[str, int]]]:
        """Write points (with leaf_id, salt, row, col) by leaf, sorted within; each leaf's files with their sizes. One shuffle."""
        generation = f"data/{uuid.uuid4().hex}"
        dealt = routed.repartition(max(1, partitions), "leaf_id", "salt").sortWithinPartitions("leaf_id", "row", "col")
        dealt.drop("salt", "row", "col").write.partitionBy("leaf_id").parquet(f"{self.root}/{generation}")
        out: dict[int, list[tuple[str, int]]] = {}
        for name, _ in self.files.list(generation):
            if name.startswith("leaf_id="):
                out[int(name[8:])] = [(f"{generation}/{name}/{f}", size) for f, size in self.files.list(f"{generation}/{name}") if f.endswith(".parquet")]
        return out

    def read_leaves(self, schema: str, paths: list[str]) -> DataFrame:
        if not paths:
            return self.spark.createDataFrame([], schema)
        return self.spark.read.schema(schema).parquet(*(f"{self.root}/{p}" for p in paths))

    def write_counts(self, name: str, counts: DataFrame) -> str:
        path = f"counts/{name}-{uuid.uuid4().hex}"
        counts.repartition(1).write.parquet(f"{self.root}/{path}")
        return path

    def drop(self) -> None:
        """Delete the layout, all versions of it."""
        self.files.fs.delete(self.files.path(self.root), True)

    def vacuum(self, keep: int = 1) -> int:
        """Delete data generations that none of the last keep versions names; their number."""
        kept = {f.split("/")[1] for v in self.versions()[-keep:] for fs in self.load(v)["files"].values() for f, _ in fs}
        gone = [n for n, _ in self.files.list("data") if n not in kept]
        for n in gone:
            self.files.delete(f"data/{n}")
        return len(gone)
