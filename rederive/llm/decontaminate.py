"""Benchmark decontamination by greedy string tiling.

Words are compared without ASCII punctuation and in lower case.  The rolling hashes of every min_match adjacent words of
the benchmark items are the seeds; a scan of the documents looks its own up among them.  Where a document and an item
share seeds, runs of seeds on one diagonal are the maximal matches; the longest is taken as a tile and its words
marked on both sides, what is left of overlapping matches stays in the race if it is still long enough, and so on
until no match of min_match words is left.  Tiles may lie in any order, so a passage whose sentences were moved is
covered as well as a plain copy.  An item whose words are covered to min_coverage or more has leaked.
"""

from __future__ import annotations

import heapq
from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rederive.llm import common as c

MIN_MATCH, MIN_COVERAGE = 5, 0.5
#: Bytes of benchmark text that one pass over the documents takes along; a larger benchmark takes more passes.
PASS_BYTES = 16 << 20

_DROP = np.zeros(256, bool)
_DROP[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True


def plain_words(col) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the folded words of each text, and each text's first word (n + 1 entries)."""
    data, offsets = c.text_bytes(col)
    keep = ~_DROP[data]
    at = np.concatenate([[0], np.cumsum(keep)])
    h, s, _ = c.words_of(data[keep])
    return h, np.searchsorted(s, at[offsets])


def tiles(pairs: np.ndarray, m: int) -> list[tuple[int, int, int]]:
    """Greedy tiles (item start, document start, length) from the pairs (item position, document position) at which m
    adjacent words agree.  Longest first; of equal ones the earliest in the item, then in the document."""
    pairs = pairs[np.lexsort((pairs[:, 0], pairs[:, 1] - pairs[:, 0]))]
    run = np.ones(len(pairs), bool)
    run[1:] = (np.diff(pairs[:, 0]) != 1) | (np.diff(pairs[:, 1]) != 1)
    at = np.flatnonzero(run)
    size = np.diff(np.append(at, len(pairs))) + m - 1
    heap = [(-int(n), int(i), int(j)) for n, (i, j) in zip(size, pairs[at], strict=True)]
    heapq.heapify(heap)
    marked_i, marked_j, out = set(), set(), []
    while heap:
        n, i, j = heapq.heappop(heap)
        free = [k for k in range(-n) if i + k not in marked_i and j + k not in marked_j]
        if len(free) == -n:
            out.append((i, j, -n))
            marked_i.update(range(i, i - n))
            marked_j.update(range(j, j - n))
            continue
        lo = 0
        for k in range(1, len(free) + 1):
            if k == len(free) or free[k] != free[k - 1] + 1:
                if k - lo >= m:
                    heapq.heappush(heap, (lo - k, i + free[lo], j + free[lo]))
                lo = k
    return out


class _Index:
    """Seeds of a bounded part of the benchmark."""

    def __init__(self, ids: list[int], texts: list[str | None], m: int) -> None:
        h, first = plain_words(pa.array(texts, pa.string()))
        seed, item, pos = [], [], []
        for k in range(len(ids)):
            own = c.rolling(h[first[k] : first[k + 1]], m)
            seed.append(own)
            item.append(np.full(len(own), k))
            pos.append(np.arange(len(own)))
        cat = lambda x, t: np.concatenate(x).astype(t) if x else np.zeros(0, t)
        seed, item, pos = cat(seed, np.uint64), cat(item, np.int64), cat(pos, np.int64)
        order = np.argsort(seed, kind="stable")
        self.seed, self.item, self.pos = seed[order], item[order], pos[order]
        self.ids, self.size, self.m = ids, np.diff(first), m
        self.words, self.first = h, first[:-1]
        self.sieve = np.zeros(1 << 20, bool)
        self.sieve[(self.seed >> np.uint64(44)).astype(np.int64)] = True

    @classmethod
    def of(cls, state: dict) -> _Index:
        out = object.__new__(cls)
        out.__dict__.update(state)
        return out

    def leaks(self, texts, coverage: float) -> list[tuple[int, int, int, int, int]]:
        """(row, item id, covered words, words of the item, tiles) of the texts' pairs at or above the coverage."""
        h, first = plain_words(texts)
        own = c.rolling(h, self.m)
        hit = np.flatnonzero(self.sieve[(own >> np.uint64(44)).astype(np.int64)])
        lo, hi = np.searchsorted(self.seed, own[hit]), np.searchsorted(self.seed, own[hit], "right")
        hit, lo, hi = hit[lo < hi], lo[lo < hi], hi[lo < hi]
        row = np.searchsorted(first, hit, "right") - 1
        inside = hit + self.m <= first[row + 1]
        n = (hi - lo)[inside]
        hit, row, lo = np.repeat(hit[inside], n), np.repeat(row[inside], n), np.repeat(lo[inside], n)
        at = lo + np.arange(len(lo)) - np.repeat(np.cumsum(n) - n, n)
        same = np.ones(len(at), bool)  # rolling hashes only propose: the words themselves are compared
        for k in range(self.m):
            same &= h[hit + k] == self.words[self.first[self.item[at]] + self.pos[at] + k]
        hit, row, at = hit[same], row[same], at[same]
        found: dict[tuple[int, int], list[int]] = defaultdict(list)
        key = row * len(self.ids) + self.item[at]
        order = np.argsort(key, kind="stable")
        for part in np.split(order, np.flatnonzero(np.diff(key[order])) + 1):
            if len(part):
                found[int(row[part[0]]), int(self.item[at[part[0]]])] = part
        out = []
        for (r, k), part in found.items():
            size = int(self.size[k])
            reach = np.zeros(size + 1, int)
            starts = np.unique(self.pos[at[part]])
            np.add.at(reach, starts, 1)
            np.add.at(reach, starts + self.m, -1)
            if (np.cumsum(reach[:-1]) > 0).sum() < coverage * size:
                continue  # not even all matches together cover enough
            laid = tiles(np.stack([self.pos[at[part]], hit[part] - first[r]], 1), self.m)
            covered = sum(x for _, _, x in laid)
            if covered >= coverage * size:
                out.append((r, self.ids[k], covered, size, len(laid)))
        return out


def _passes(benchmark: DataFrame, item_id: str, text: str, m: int):
    """The benchmark in parts of at most PASS_BYTES of text (or one item), each as a broadcast index."""
    spark = benchmark.sparkSession
    items = benchmark.select(F.col(item_id).cast("long").alias("id"), F.col(text).cast("string").alias("text")).where("id is not null and text is not null")
    total = items.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    n = int(total // PASS_BYTES) + 1
    for k in range(n):
        part = items if n == 1 else items.where(F.pmod(F.xxhash64("id"), F.lit(n)) == k)
        rows = sorted((r["id"], r["text"]) for r in part.collect())
        # as plain arrays: a broadcast is pickled by reference, and executors need not have this package
        yield spark.sparkContext.broadcast(vars(_Index([i for i, _ in rows], [t for _, t in rows], m)))


def leaks(df: DataFrame, benchmark: DataFrame, min_match: int = MIN_MATCH, min_coverage: float = MIN_COVERAGE, id_col: str = "doc_id", text_col: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """A row for each document and benchmark item that it leaks: doc_id, item_id, covered, item_words, n_tiles, coverage.

    Null and empty texts leak nothing.  Items of fewer than min_match words can't be told from chance and are matched
    by nothing.  Rows with equal doc_ids are judged one by one.  Either table may be empty."""
    out = pa.schema([("doc_id", pa.int64()), ("item_id", pa.int64()), ("covered", pa.int64()), ("item_words", pa.int64()), ("n_tiles", pa.int64()), ("coverage", pa.float64())])
    sql = "doc_id long, item_id long, covered long, item_words long, n_tiles long, coverage double"
    docs = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    all_ = None
    for index in _passes(benchmark, item_id, item_text, min_match):

        def find(batches, index=index):
            for b in batches:
                for some in c.slices([b], "text"):
                    ids = some.column(0).to_pylist()
                    rows = [(ids[r], i, n, size, k, n / size) for r, i, n, size, k in _Index.of(index.value).leaks(some.column(1), min_coverage)]
                    yield pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True) if rows else [[]] * 6, out.types, strict=True)], schema=out)

        part = docs.mapInArrow(find, sql)
        all_ = part if all_ is None else all_.union(part)
    return all_


def without_leaks(df: DataFrame, benchmark: DataFrame, min_match: int = MIN_MATCH, min_coverage: float = MIN_COVERAGE, text_col: str = "text", item_id: str = "item_id", item_text: str = "text") -> DataFrame:
    """df without the documents that leak an item; one scan for each part of the benchmark, no shuffle."""
    for index in _passes(benchmark, item_id, item_text, min_match):

        def keep(batches, index=index):
            for b in batches:
                for some in c.slices([b], text_col):
                    ok = np.ones(some.num_rows, bool)
                    ok[[r for r, *_ in _Index.of(index.value).leaks(some.column(text_col), min_coverage)]] = False
                    yield some.filter(pa.array(ok))

        df = df.mapInArrow(keep, df.schema)
    return df
