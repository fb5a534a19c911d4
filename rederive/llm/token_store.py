"""Token ids as Parquet, readable in parts.

A store is a folder of Parquet files in ascending order of doc_id.  A row holds doc_id, part (the file's number),
local_start (ids before it in its file), n_tokens and tokens (list of int).  Ids are dictionary-encoded: a vocabulary
of 50,000 fits one dictionary page, so an id costs 16 bits before compression; doc_id and local_start ascend and
are delta-encoded where the dictionary doesn't pay.  Row groups and pages are small and carry page indexes, so a read
of a few documents touches a few pages, and a read of counts touches no ids.
"""

from __future__ import annotations

import zlib
from itertools import accumulate

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from rederive.llm import common as c
from rederive.llm.tokens import encoder

_SCHEMA = pa.schema([("doc_id", pa.int64()), ("part", pa.int32()), ("local_start", pa.int64()), ("n_tokens", pa.int64()), ("tokens", pa.list_(pa.int32()))])
_SQL = "doc_id long, part int, local_start long, n_tokens long, tokens array<int>"


class TokenStore:
    """Token ids in files; ``write`` makes one, the constructor opens one."""

    def __init__(self, spark: SparkSession, path: str) -> None:
        self.spark, self.path = spark, path

    @classmethod
    def write(cls, df: DataFrame, path: str, tokenizer: str, end_id: int | None = 0, id_col: str = "doc_id", text_col: str = "text", row_group: int = 8 << 20, page: int = 64 << 10, bytes_each: int = 16 << 20) -> TokenStore:
        """Encode every whole text (null: empty), end_id behind each, in ascending order of the id (nulls first,
        rows with the same id in the order of their texts).  Other columns are left out.  An empty table gives an
        empty store."""

        def encode(batches):
            run, part, total = encoder(tokenizer, end_id), TaskContext.get().partitionId(), 0
            for b in batches:
                for some in c.slices([b], "text", 2_000_000, keep="tokens"):
                    ids = run(some.column(1).to_pylist())
                    n = np.fromiter((len(x) // 4 for x in ids), np.int64, len(ids))
                    ends = np.cumsum(n)
                    flat = pa.array(np.frombuffer(b"".join(ids), "<i4"))
                    tokens = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], ends]).astype(np.int32)), flat)
                    yield pa.RecordBatch.from_arrays([some.column(0), pa.array(np.full(len(n), part, np.int32)), pa.array(total + ends - n), pa.array(n), tokens], schema=_SCHEMA)
                    total += int(n.sum())

        spark = df.sparkSession
        df = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
        dealt = df.repartitionByRange(c.n_tasks(df, bytes_each), "doc_id").sortWithinPartitions("doc_id", "text")
        options = {"compression": "lz4_raw", "parquet.block.size": row_group, "parquet.page.size": page, "parquet.enable.dictionary": "true", "parquet.writer.version": "v2"}
        dealt.mapInArrow(encode, _SQL).write.options(**options).parquet(f"{path}/ids")
        return cls(spark, path)

    def rows(self) -> DataFrame:
        return self.spark.read.schema(_SQL).parquet(f"{self.path}/ids")

    def offsets(self) -> dict[int, int]:
        """part -> ids in the files before it.  Reads counts only; a row for each file comes to the driver."""
        total = sorted((r["part"], r["n"]) for r in self.rows().groupBy("part").agg(F.sum("n_tokens").alias("n")).collect())
        return dict(zip((p for p, _ in total), accumulate((n for _, n in total), initial=0), strict=False))

    def _with_start(self, df: DataFrame) -> DataFrame:
        # a row for each file: as many as the write had tasks, at most a million
        at = self.spark.createDataFrame(list(self.offsets().items()), "part int, before long")
        return df.join(F.broadcast(at), "part").withColumn("start", F.col("local_start") + F.col("before")).drop("part", "local_start", "before")

    def metadata(self) -> DataFrame:
        """doc_id, n_tokens, start (ids of all documents before it), without touching an id."""
        return self._with_start(self.rows().drop("tokens"))

    def tokens(self, doc_ids: list[int] | None = None) -> DataFrame:
        """doc_id, n_tokens, tokens, start; of the documents given, found by the page index, or of all."""
        rows = self.rows()
        return self._with_start(rows if doc_ids is None else rows.where(F.col("doc_id").isin(doc_ids)))

    def checksums(self) -> DataFrame:
        """doc_id, start, n_tokens, ids_crc32 (of the ids as little-endian unsigned 32-bit integers), from the files."""
        before = self.offsets()
        out = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64()), ("ids_crc32", pa.int64())])

        def crc(batches):
            for b in batches:
                tokens = b.column(4)
                ends = tokens.offsets.to_numpy()
                flat = memoryview(tokens.values.to_numpy(zero_copy_only=False).astype("<i4", copy=False)).cast("B")
                sums = [zlib.crc32(flat[4 * lo : 4 * hi]) for lo, hi in zip(ends[:-1].tolist(), ends[1:].tolist(), strict=True)]
                base = np.fromiter(map(before.__getitem__, b.column(1).to_pylist()), np.int64, b.num_rows)
                yield pa.RecordBatch.from_arrays([b.column(0), pa.array(b.column(2).to_numpy() + base), pa.array(np.diff(ends).astype(np.int64)), pa.array(sums, pa.int64())], schema=out)

        return self.rows().mapInArrow(crc, "doc_id long, start long, n_tokens long, ids_crc32 long")
