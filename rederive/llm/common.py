"""What the training-data operators share: staging in the shared folder, vectorised word hashes, packed
exchanges and connected components."""

from __future__ import annotations

import atexit
import contextlib
import ctypes
import gc
import shutil
import sys
import tempfile
import uuid
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

# ---------------------------------------------------------------------------------------------- staging


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: ``spark.checkpoint.dir`` if the cluster names one, else
    (tests on one machine) a fresh temporary folder that becomes this session's checkpoint folder."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if not root:
        try:
            root = spark.sparkContext._jsc.sc().getCheckpointDir().get()
        except Exception:  # an empty Option
            root = None
    if not root:
        master = spark.sparkContext.master
        if not master.startswith("local[") and master != "local":
            raise ValueError("spark.checkpoint.dir must name a folder that all executors share")
        root = "file://" + tempfile.mkdtemp(prefix="shared-")
        spark.sparkContext.setCheckpointDir(root)
    return root.rstrip("/")


def shared_path(spark: SparkSession, name: str) -> str:
    """A fresh path in the shared folder; on one machine it goes when the process ends."""
    path = f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"
    if spark.sparkContext.master.startswith("local["):
        atexit.register(shutil.rmtree, path.removeprefix("file://"), ignore_errors=True)
    return path


def staged(df: DataFrame, name: str, **options: str) -> DataFrame:
    """Write df as Parquet under the shared folder and read it back: cuts the lineage, survives lost executors."""
    spark = df.sparkSession
    path = shared_path(spark, f"stage/{name}")
    _written.append(path)
    df.write.options(**{"compression": "zstd", **options}).parquet(path)
    return spark.read.schema(df.schema).parquet(path)


#: Paths that ``staged`` wrote in this process, in order.
_written: list[str] = []


def drop_since(spark: SparkSession, mark: int, keep: DataFrame | None = None) -> None:
    """Delete what ``staged`` wrote since _written had `mark` paths, but for what `keep` reads."""
    own = {f.rpartition("/")[0].rpartition("/")[2] for f in keep.inputFiles()} if keep is not None else set()
    for path in _written[mark:]:
        if path.rpartition("/")[2] not in own:
            p = spark._jvm.org.apache.hadoop.fs.Path(path)
            p.getFileSystem(spark._jsc.hadoopConfiguration()).delete(p, True)
    _written[mark:] = [x for x in _written[mark:] if x.rpartition("/")[2] in own]


def drop_staged(df: DataFrame) -> None:
    """Delete what ``staged`` wrote, once nothing will read it again."""
    jvm = df.sparkSession._jvm
    for f in df.inputFiles()[:1]:
        p = jvm.org.apache.hadoop.fs.Path(f).getParent()
        p.getFileSystem(df.sparkSession._jsc.hadoopConfiguration()).delete(p, True)


def input_bytes(df: DataFrame) -> int:
    """Catalyst's estimate of df's size in bytes; counted in one pass where Catalyst knows nothing."""
    size = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if size < 1 << 56:
        return size
    each = [F.coalesce(F.octet_length(f"`{k}`"), F.lit(0)) if t in ("string", "binary") else F.lit(64) for k, t in df.dtypes]
    return int(df.agg(F.sum(sum(each, F.lit(0)).cast("long"))).first()[0] or 0)


def n_tasks(df: DataFrame, bytes_each: int = 16 << 20) -> int:
    """Shuffle partitions for work that grows with df's bytes: never under the session's own number."""
    own = int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    return max(own, min(1_000_000, input_bytes(df) // bytes_each))


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


# ------------------------------------------------------------------------------------------ word hashes

_rng = np.random.Generator(np.random.PCG64(20240229))
#: A random odd-spread 64-bit value for each byte.
_BYTE = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
_BASE = np.uint64(0x9E3779B97F4A7C15)
SPACE = np.zeros(256, bool)
SPACE[[0x20, 0x09, 0x0A, 0x0B, 0x0C, 0x0D]] = True
LOWER = np.arange(256, dtype=np.uint8)
LOWER[65:91] += 32


def _powers(n: int, base: np.uint64) -> np.ndarray:
    out = np.empty(n, np.uint64)
    out[0] = 1
    k = 1
    while k < n:
        m = min(k, n - k)
        out[k : k + m] = out[:m] * (out[k - 1 : k] * base)
        k += m
    return out


#: Bytes up to which prefix sums and tables of powers serve.
_PREFIX = 1 << 21


def process_cache() -> dict:
    """Lives as long as the Python process, over tasks; never pickled with a function."""
    return sys.__dict__.setdefault("_rederive_cache", {})


def big_cache(owner: str) -> dict:
    """The one large table that a process keeps, by the operator it serves: another operator's is dropped."""
    cache = process_cache()
    if cache.get("owner") != owner:
        cache["owner"], cache["big"] = owner, {}
        give_back()
    return cache["big"]


def give_back() -> None:
    """Return freed memory to the system: workers live on over stages, and each keeps its peak otherwise."""
    gc.collect()
    pa.default_memory_pool().release_unused()
    with contextlib.suppress(OSError, AttributeError):  # only the GNU library can
        ctypes.CDLL(None).malloc_trim(0)


def _tables() -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2**64."""
    if "powers" not in (kept := process_cache()):
        inverse = np.uint64(pow(int(_BASE), -1, 1 << 64))
        kept["powers"] = _powers(_PREFIX, _BASE), _powers(_PREFIX, inverse)
    return kept["powers"]


def mix(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser: every input bit moves every output bit."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x ^= x >> np.uint64(27)
    x = x * np.uint64(0x94D049BB133111EB)
    x ^= x >> np.uint64(31)
    return x


def words_of(bytes_: np.ndarray, fold: np.ndarray | None = LOWER) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Hashes, start and end byte offsets of the words ``[^\\x20\\x09-\\x0D]+`` in a byte array.

    fold: a 256-entry byte map applied before hashing (LOWER folds A-Z), or None."""
    n = len(bytes_)
    if not n:
        z = np.zeros(0, np.int64)
        return np.zeros(0, np.uint64), z, z
    space = SPACE[bytes_]
    edge = np.empty(n + 1, bool)
    edge[0], edge[n] = not space[0], not space[-1]
    np.not_equal(space[1:], space[:-1], out=edge[1:n])
    at = np.flatnonzero(edge)
    start, end = at[0::2], at[1::2]
    if not len(start):
        return np.zeros(0, np.uint64), start, end
    if fold is not None:
        bytes_ = fold[bytes_]
    length = end - start
    if n <= _PREFIX:
        up, down = _tables()
        total = np.empty(n + 1, np.uint64)
        total[0] = 0
        np.cumsum(_BYTE[bytes_] * down[:n], out=total[1:])
        return mix((total[end] - total[start]) * up[end - 1] + length.astype(np.uint64)), start, end
    # A text beyond the tables: one byte of every word that is still long enough at a time; long words go alone.
    out, live, k = np.zeros(len(start), np.uint64), np.arange(len(start)), 0
    while len(live) and k < 64:
        out[live] = out[live] * _BASE + _BYTE[bytes_[start[live] + k]]
        k += 1
        live = live[length[live] > k]
    up = _tables()[0]
    for i in live:
        rest = bytes_[start[i] + k : end[i]]
        for at in range(0, len(rest), _PREFIX):
            part = _BYTE[rest[at : at + _PREFIX]]
            out[i : i + 1] = out[i : i + 1] * (up[len(part) - 1 : len(part)] * _BASE) + (part * up[: len(part)][::-1]).sum(dtype=np.uint64)
    return mix(out + length.astype(np.uint64)), start, end


def text_bytes(col: pa.ChunkedArray | pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """UTF-8 bytes of a string column with one line feed after each value, and each value's offset (n + 1);
    nulls count as empty."""
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    if isinstance(col, pa.ChunkedArray):
        col = pa.concat_arrays(col.chunks) if col.num_chunks else pa.array([], pa.string())
    col = col.cast(pa.large_binary()).fill_null(b"")
    values = col.to_pylist()
    size = np.fromiter(map(len, values), np.int64, len(values)) + 1
    data = np.frombuffer(b"\n".join([*values, b""]), np.uint8) if values else np.zeros(0, np.uint8)
    return data, np.concatenate([[0], np.cumsum(size)]).astype(np.int64)


def doc_words(col, fold: np.ndarray | None = LOWER):
    """(hashes, start, end, first): word hashes of a whole string column and, for each value, the index of its
    first word (n + 1 entries); also the bytes."""
    data, offsets = text_bytes(col)
    h, s, e = words_of(data, fold)
    return h, s, e, np.searchsorted(s, offsets), data


def rolling(h: np.ndarray, n: int) -> np.ndarray:
    """Hash of each n consecutive entries of h (len(h) - n + 1 of them)."""
    if len(h) < n:
        return np.zeros(0, np.uint64)
    out = np.zeros(len(h) - n + 1, np.uint64)
    for i in range(n):
        out = out * np.uint64(0xD6E8FEB86659FD93) + h[i : len(h) - n + 1 + i]
    return mix(out)


def slices(batches: Iterable[pa.RecordBatch], text: str, chars: int = 2_000_000, keep: str = "") -> Iterator[pa.RecordBatch]:
    """Cut batches so that each holds about chars bytes of the text column, one row at least.  keep: the owner of the
    large table that may stay in this process."""
    big_cache(keep)
    for b in batches:
        if not keep:
            give_back()
        size = pa.compute.binary_length(b.column(text)).fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
        part = np.cumsum(size) // chars
        cut = np.flatnonzero(np.diff(part)) + 1
        for lo, hi in zip([0, *cut], [*cut, b.num_rows], strict=True):
            if hi > lo:
                yield b.slice(lo, hi - lo)


# --------------------------------------------------------------------------------- connected components


def components(edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """(node, component): the smallest node reachable from each node of an edge list of longs.

    Alternates two star contractions until the edges stop changing: each node's larger neighbours are linked to
    its smallest neighbour, then its smaller ones are.  Both steps are a groupBy-min with map-side combining and an
    equi-join that AQE can split where a node is hot.  Each round is written to the shared folder, so that
    lineage stays short and a lost executor costs one round.  Rounds grow with the logarithm of the longest path.
    """
    e = edges.select(F.least(a, b).alias("u"), F.greatest(a, b).alias("v")).where("u < v").distinct()
    e = staged(e, "edges")
    before = None
    for _ in range(60):
        both = e.union(e.select(F.col("v").alias("u"), F.col("u").alias("v")))
        low = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("m", "u").alias("m"))
        large = both.where("v > u").join(low, "u").select("m", "v").where("m < v").distinct()
        # now v's smaller neighbours are m; all of them, and v, are linked to the least
        low = large.groupBy("v").agg(F.min("m").alias("r"))
        small = large.join(low, "v").select(F.explode(F.array(F.struct("r", F.col("m").alias("x")), F.struct("r", F.col("v").alias("x")))).alias("s")).select(F.col("s.r").alias("u"), F.col("s.x").alias("v"))
        new = staged(small.where("u < v").distinct(), "edges")
        now = new.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first()
        drop_staged(e)
        e = new
        if now == before or not now[0]:
            break
        before = now
    else:
        raise RuntimeError("the components did not settle")
    return e.select(F.col("v").alias("node"), F.col("u").alias("component"))
