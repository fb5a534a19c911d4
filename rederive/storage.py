"""Small files on whatever file system the data lies on, through Hadoop's own interface."""

from __future__ import annotations

import atexit
import json
import shutil
import tempfile
import uuid

from pyspark.sql import SparkSession


class Files:
    """Text files, folders and atomic creation under any path that Spark can read."""

    def __init__(self, spark: SparkSession) -> None:
        self.spark, self.jvm = spark, spark._jvm

    def _at(self, path: str):
        p = self.jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def exists(self, path: str) -> bool:
        fs, p = self._at(path)
        return fs.exists(p)

    def create(self, path: str, text: str, overwrite: bool = False) -> bool:
        """Write a file; False if it was there and may not be overwritten (the first of two writers wins)."""
        fs, p = self._at(path)
        try:
            out = fs.create(p, overwrite)
        except Exception as e:
            if fs.exists(p):
                return False
            raise e
        out.write(bytearray(text.encode()))
        out.close()
        return True

    def read(self, path: str) -> str:
        fs, p = self._at(path)
        stream = fs.open(p)
        try:
            return bytes(self.jvm.org.apache.commons.io.IOUtils.toByteArray(stream)).decode()
        finally:
            stream.close()

    def list(self, path: str) -> list[str]:
        """Full paths of what a folder holds, in order of their names; a folder that isn't there holds nothing."""
        fs, p = self._at(path)
        return sorted(s.getPath().toString() for s in fs.listStatus(p)) if fs.exists(p) else []

    def size(self, path: str) -> int:
        fs, p = self._at(path)
        return int(fs.getContentSummary(p).getLength()) if fs.exists(p) else 0

    def delete(self, path: str) -> None:
        fs, p = self._at(path)
        fs.delete(p, True)

    def rename(self, old: str, new: str) -> bool:
        fs, p = self._at(old)
        q = self.jvm.org.apache.hadoop.fs.Path(new)
        fs.mkdirs(q.getParent())
        return not fs.exists(q) and fs.rename(p, q)

    def read_json(self, path: str):
        return json.loads(self.read(path))


def private_root(spark: SparkSession) -> str:
    """A fresh folder that driver and executors share: in the cluster's checkpoint folder if it names one, else (one
    machine) a temporary folder that goes when the process ends."""
    shared = spark.conf.get("spark.checkpoint.dir", None)
    if shared:
        root = f"{shared.rstrip('/')}/derived-{uuid.uuid4().hex}"
        if spark.sparkContext.master.startswith("local["):  # one machine: nobody else will read it
            atexit.register(shutil.rmtree, root.removeprefix("file://"), ignore_errors=True)
        return root
    if not spark.sparkContext.master.startswith("local"):
        raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
    keep = tempfile.TemporaryDirectory(prefix="derived-", ignore_cleanup_errors=True)
    atexit.register(keep.cleanup)
    return f"file://{keep.name}"
