"""Append-only inputs as ordered lists of immutable extents, each known by a fingerprint of its content."""

from __future__ import annotations

import json
import time
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rederive.fingerprint.rabin import hexed, rabin
from rederive.plans.match import SegmentIndex
from rederive.storage import Files



def _hashable(f: T.StructField) -> list:
    """What fixes a column's value for hashing: the hash functions pass over nulls and take both zeros for one."""
    c = F.col(f"`{f.name}`")
    if isinstance(f.dataType, T.ArrayType | T.MapType | T.StructType):
        return [F.to_json(F.struct(c.alias("v")), {"ignoreNullFields": "false"})]
    if isinstance(f.dataType, T.FloatType | T.DoubleType):
        return [c.isNull(), c, F.when(c == 0, c.cast("string"))]
    if isinstance(f.dataType, T.NullType):
        return [c.isNull()]
    return [c.isNull(), c]


EMPTY = {"n": 0, "x": 0, "s": 0, "x2": 0, "s2": 0}


def row_digests(df: DataFrame, by: str) -> DataFrame:
    """For each extent: rows, and order-free digests of two 64-bit hashes of each row; one pass, partly summed before
    the shuffle.  Digests of disjoint sets of rows add up, so an extent that grows needs only its new rows read."""
    parts = [x for f in df.schema if f.name != by for x in _hashable(f)]
    h = df.select(by, F.xxhash64(F.lit(1), *parts).alias("h"), F.xxhash64(F.lit(2), *parts[::-1]).alias("g"))
    exact = lambda c: F.sum(F.col(c).cast("decimal(38,0)"))
    return h.groupBy(by).agg(F.count("*").alias("n"), F.expr("bit_xor(h)").alias("x"), exact("h").alias("s"), F.expr("bit_xor(g)").alias("x2"), exact("g").alias("s2"))


class Streams:
    """Streams under one root; a manifest a version, never changed once written."""

    def __init__(self, spark, root: str) -> None:
        self.spark, self.root, self.files = spark, root, Files(spark)
        self._index: dict[tuple[str, int], SegmentIndex] = {}
        self._last: dict[str, dict] = {}

    def _save(self, name: str, manifest: dict) -> dict:
        manifest["version"] = self._last.get(name, {}).get("version", 0) + 1
        if not self.files.create(f"{self.root}/streams/{name}/manifest-{manifest['version']:08d}.json", json.dumps(manifest)):
            raise RuntimeError(f"another writer appended to {name} first")
        self._last[name] = manifest
        return manifest

    def manifest(self, name: str) -> dict:
        if name not in self._last:
            found = [p for p in self.files.list(f"{self.root}/streams/{name}") if "manifest-" in p]
            if not found:
                raise KeyError(name)
            self._last[name] = self.files.read_json(found[-1])
        return self._last[name]

    def _fp(self, schema: str, d: dict) -> str:
        return hexed(rabin().of(f"{schema}|{d['n']}|{d['x']}|{d['s']}|{d['x2']}|{d['s2']}".encode()))

    def _extents(self, name: str, df: DataFrame, by: str, base: int) -> list[dict]:
        """Write df's rows, an extent for each value of the ordinal `by`, and fingerprint them."""
        path = f"{self.root}/streams/{name}/v{time.time_ns()}"
        # gathered by extent, but a large extent stays split over tasks: AQE cuts rebalanced partitions by size
        df.hint("rebalance", by).write.partitionBy(by).option("compression", "zstd").parquet(path)
        schema = T.StructType([f for f in df.schema if f.name != by])
        back = self.spark.read.schema(T.StructType([*schema, T.StructField(by, T.IntegerType())])).parquet(path)
        got = {r[by]: {k: int(r[k]) for k in EMPTY} for r in row_digests(back, by).collect()}
        out = []
        for k in range(max(got, default=-1) + 1):
            d = got.get(k, EMPTY)
            where = f"{path}/{by}={k}"
            out.append({"no": base + k, "paths": [where] if d["n"] else [], "digest": d, "fp": self._fp(schema.json(), d), "bytes": self.files.size(where) if d["n"] else 0, "added": time.time()})
        return out

    def create(self, name: str, df: DataFrame, extent: str, tag: str | None = None) -> dict:
        """A stream from rows; extent: SQL for the ordinal (0 up) of a row's extent.  Ordinals without rows become empty
        extents.  tag: as for ``append``."""
        df = df.withColumn("_extent", F.expr(extent).cast("int"))
        schema = T.StructType([f for f in df.schema if f.name != "_extent"])
        return self._save(name, {"name": name, "schema": schema.json(), "extents": self._extents(name, df, "_extent", 0), "tags": [tag] if tag is not None else []})

    def append(self, name: str, df: DataFrame, into_last: bool = False, tag: str | None = None) -> dict:
        """Add an extent; or rows to the last one, as a new version of it (its old files stay).  tag: a name for this
        append; it is kept in the manifest along with the extent, so an append that is tried again adds nothing."""
        old = self.manifest(name)
        if tag is not None and tag in old.get("tags", []):
            return old
        df = df.select(*(f.name for f in T.StructType.fromJson(json.loads(old["schema"])))).withColumn("_extent", F.lit(0))
        new = self._extents(name, df, "_extent", len(old["extents"])) or [{"no": len(old["extents"]), "paths": [], "digest": EMPTY, "fp": self._fp(old["schema"], EMPTY), "bytes": 0, "added": time.time()}]
        extents = list(old["extents"])
        if into_last and extents:
            a, b = extents.pop(), new[0]
            d = {k: v ^ b["digest"][k] if k[0] == "x" else v + b["digest"][k] for k, v in a["digest"].items()}
            new = [{**b, "no": a["no"], "paths": a["paths"] + b["paths"], "digest": d, "fp": self._fp(old["schema"], d), "bytes": a["bytes"] + b["bytes"]}]
        return self._save(name, {"name": name, "schema": old["schema"], "extents": extents + new, "tags": [*old.get("tags", []), *([tag] if tag is not None else [])]})

    def schema(self, name: str) -> T.StructType:
        return T.StructType.fromJson(json.loads(self.manifest(name)["schema"]))

    def index(self, name: str) -> SegmentIndex:
        m = self.manifest(name)
        key = name, m["version"]
        if key not in self._index:
            self._index[key] = SegmentIndex([e["fp"] for e in m["extents"]])
        return self._index[key]

    def count(self, name: str) -> int:
        return len(self.manifest(name)["extents"])

    def read(self, name: str, lo: int = 0, hi: int | None = None) -> DataFrame:
        """Rows of the extents lo to hi."""
        paths = [p for e in self.manifest(name)["extents"][lo:hi] for p in e["paths"]]
        schema = self.schema(name)
        return self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)

    def bytes(self, name: str, lo: int = 0, hi: int | None = None) -> int:
        return sum(e["bytes"] for e in self.manifest(name)["extents"][lo:hi])

    def frame(self, name: str) -> DataFrame:
        """The manifest as rows."""
        rows = [(e["no"], e["digest"]["n"], e["bytes"], e["fp"]) for e in self.manifest(name)["extents"]]
        return self.spark.createDataFrame(rows, "extent_no int, n_rows bigint, n_bytes bigint, fp string")


def fingerprint_files(df: DataFrame, chunk: int = 4 << 20) -> DataFrame:
    """path, length, fp (hex) of binary files (path, content), by polynomial values of their bytes."""

    def run(batches):
        import pyarrow as pa

        r = rabin(64)
        for b in batches:
            fps = []
            for x in b.column(1).to_pylist():
                v = 1
                for at in range(0, len(x), chunk):
                    part = x[at : at + chunk]
                    v = r.concat(v, r.of_large(part), len(part))
                fps.append(hexed(v, 64))
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array([len(x) for x in b.column(1).to_pylist()], pa.int64()), pa.array(fps)], names=["path", "length", "fp"])

    return df.select("path", "content").mapInArrow(run, "path string, length long, fp string")


def union_all(parts: list[DataFrame]) -> DataFrame:
    return reduce(lambda a, b: a.unionByName(b), parts)
