"""Vector bin packing of examples into sequences, under limits on tokens, segments and loss-bearing tokens at once.

Bins are filled one at a time.  Of the kinds of items that still fit, the one whose demands have the largest dot
product with what the bin has left (both as shares of the limits, weighted by how scarce each is among the items that
wait) goes in next: an item that asks most for what the bin has most of.  Items with equal demands are one kind, so
a choice costs one small matrix product however many items wait.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rederive.llm import common as c
from rederive.llm.tokens import encoder


class Packer:
    """Packs items given in bulk; an unfilled last bin stays open for the next bulk.

    limits: tokens, segments, loss-bearing tokens of a bin.  divisible: an item may be cut, at any token, to fill a
    bin's last place (each part is a segment; its loss-bearing tokens are those it holds, if all are, else in
    proportion, rounded up)."""

    def __init__(self, limits: tuple[int, int, int], divisible: bool) -> None:
        self.limits, self.divisible = np.array(limits, np.int64), divisible
        self.left, self.bin, self.used, self.open = self.limits.copy(), 0, False, []

    def close(self) -> list[tuple[int, list]]:
        """The open bin: its number and pieces (item, start, length, offset)."""
        out = [(self.bin, self.open)] if self.open else []
        self.bin += bool(self.open)
        self.left, self.open = self.limits.copy(), []
        return out

    def add(self, items: list, demands: np.ndarray) -> list[tuple[int, list]]:
        """Pack all items; returns the bins that were closed.  demands: a row (tokens, segments, loss) an item."""
        if not len(items):
            return []
        kinds, kind = np.unique(demands, axis=0, return_inverse=True)
        kind = kind.reshape(-1)
        wait: list[list] = [[] for _ in kinds]
        for i in range(len(items) - 1, -1, -1):
            wait[kind[i]].append((items[i], 0))
        count = np.array([len(w) for w in wait])
        if not self.divisible and (over := (kinds > self.limits).any(1)).any():
            raise ValueError(f"an item asks for more than a whole bin: {kinds[over][0].tolist()}, limits {self.limits.tolist()}")
        share = kinds / self.limits
        closed: list[tuple[int, list]] = []
        weight, waiting = None, len(items)
        while waiting:
            if weight is None or not self.open:
                scarce = count @ share
                weight = scarce / max(scarce.sum(), 1e-12) / self.limits
            fits = (count > 0) & (kinds[:, 0] <= self.left[0]) & (kinds[:, 1] <= self.left[1]) & (kinds[:, 2] <= self.left[2])
            score = (share @ (weight * self.left) + 1) * fits
            k = int(score.argmax())
            if fits[k]:
                self._put(wait[k].pop(), kinds[k], kinds[k])
                count[k] -= 1
                waiting -= 1
            elif self.divisible and self.left.min() > 0:
                k = int(np.flatnonzero(count)[np.argmax(kinds[count > 0, 0])])
                (item, at), whole = wait[k].pop(), kinds[k]
                count[k] -= 1
                n = int(min(self.left[0], self.left[2] * whole[0] // max(whole[2], 1)))
                n = min(n, int(whole[0]) - 1)
                if n < 1:
                    wait[k].append((item, at))
                    count[k] += 1
                    closed += self.close()
                    continue
                loss = -(-n * int(whole[2]) // int(whole[0]))
                self._put((item, at), whole, np.array([n, 1, loss]))
                rest = np.array([[whole[0] - n, 1, max(0, whole[2] - loss)]])
                same = np.flatnonzero((kinds == rest).all(1))
                if len(same):
                    k = int(same[0])
                else:
                    kinds, share = np.concatenate([kinds, rest]), np.concatenate([share, rest / self.limits])
                    count, k = np.append(count, 0), len(kinds) - 1
                    wait.append([])
                wait[k].append((item, at + n))
                count[k] += 1
            else:
                closed += self.close()
            if self.left[0] == 0:
                closed += self.close()
        return closed

    def _put(self, item: tuple, whole: np.ndarray, took: np.ndarray) -> None:
        self.open.append((*item, int(took[0]), int(self.limits[0] - self.left[0])))
        self.left = self.left - took


def halves(pieces: list, total: int) -> list[list]:
    """Cut an unfilled bin into sequences whose lengths are powers of two, which need no padding."""
    out, at, stream = [], 0, [[*p] for p in pieces]
    for k in range(total.bit_length() - 1, -1, -1):
        if total >> k & 1:
            room, seq = 1 << k, []
            while room:
                item, start, length, _ = stream[at]
                n = min(room, length)
                seq.append((item, start, n, (1 << k) - room))
                room -= n
                if n == length:
                    at += 1
                else:
                    stream[at] = [item, start + n, length - n, 0]
            out.append(seq)
    return out


_PIECES = pa.schema([(x, pa.int64()) for x in ("doc_id", "start", "length", "ids_crc32", "doc_tokens", "sequence_id", "offset")])


def pack_documents(df: DataFrame, tokenizer: str, length: int = 1024, max_segments: int = 256, max_loss: int | None = None, end_id: int | None = 0, id_col: str = "doc_id", text_col: str = "text", buffer_tokens: int = 2_000_000, thrifty: bool = False) -> DataFrame:
    """Pack all documents (null text: empty), end_id behind each, into sequences of at most length tokens.

    Every token of a document bears loss.  Documents are cut freely: whole sequences of one document first, then the
    remainders are packed by their vectors, the largest one that waits filling a bin's last place.  A task packs what
    it reads, without a shuffle, in bulks of about buffer_tokens; its last sequence, if not full, is cut into
    lengths that are powers of two.  A row for each piece: doc_id, start, length, ids_crc32, doc_tokens, sequence_id,
    offset.  Repeated doc_ids and nulls stay rows of their own; an empty table gives no pieces.  thrifty: workers hold less
    memory and take more time, for the same pieces."""
    df = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    max_loss = max_loss or length

    def run(batches):
        encode, part = encoder(tokenizer, end_id, thrifty), TaskContext.get().partitionId()
        packer, whole, extra = Packer((length, max_segments, max_loss), True), 0, 0
        items, demands, held, room = [], [], 0, min(length, max_loss)

        def rows(bins):
            out = []
            for number, pieces in bins:
                for (doc, ids, base), start, n, offset in pieces:
                    at = base + start
                    out.append((doc, at, n, zlib.crc32(ids[4 * at : 4 * (at + n)]), len(ids) // 4, part << 33 | number, offset))
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*out, strict=True)] if out else [pa.array([], pa.int64())] * 7, schema=_PIECES)

        def pack():
            nonlocal items, demands, held
            bins = packer.add(items, np.array(demands, np.int64).reshape(-1, 3))
            items, demands, held = [], [], 0
            return rows([(2 * n, p) for n, p in bins])

        for b in batches:
            if thrifty:
                c.give_back()
            for some in c.slices([b], "text", 1_000_000, keep="tokens"):
                full = []
                for doc, ids in zip(some.column(0).to_pylist(), map(memoryview, encode(some.column(1).to_pylist())), strict=True):
                    n = len(ids) // 4
                    rest = n % room
                    for at in range(0, n - rest, room):
                        full.append((2 * whole + 1, [((doc, ids, at), 0, room, 0)]))
                        whole += 1
                    if rest:
                        items.append((doc, ids, n - rest))
                        demands.append((rest, 1, rest))
                    held += n
                yield rows(full)
                if held >= buffer_tokens:
                    yield pack()
        yield pack()
        for number, pieces in packer.close():
            for k, seq in enumerate(halves(pieces, sum(p[2] for p in pieces))):
                yield rows([(2 * (number + k), seq)])

    return df.mapInArrow(run, "doc_id long, start long, length long, ids_crc32 long, doc_tokens long, sequence_id long, offset long")


def pack_examples(df: DataFrame, id_col: str, limits: tuple[int, int, int], tokens: str = "n_tokens", segments: str = "n_segments", loss: str = "n_loss", bulk: int = 100_000) -> DataFrame:
    """Pack whole examples (instruction data: never cut) by their counts of tokens, segments and loss-bearing tokens.

    Returns id, bin_id and offset (in tokens).  Packs what each task reads, in bulks.  Nulls count as zero demand; an
    example that asks for more than a whole bin is an error, since dropping or cutting it would change the data."""
    df = df.select(F.col(id_col).cast("long").alias("id"), *(F.coalesce(F.col(x).cast("long"), F.lit(0)).alias(y) for x, y in ((tokens, "t"), (segments, "s"), (loss, "l"))))
    out = pa.schema([("id", pa.int64()), ("bin_id", pa.int64()), ("offset", pa.int64())])

    def run(batches):
        part, packer = TaskContext.get().partitionId(), Packer(limits, False)

        def rows(bins):
            flat = [(item, part << 33 | number, offset) for number, pieces in bins for item, _, _, offset in pieces]
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in zip(*flat, strict=True)] if flat else [pa.array([], pa.int64())] * 3, schema=out)

        for b in batches:
            for at in range(0, b.num_rows, bulk):
                some = b.slice(at, bulk)
                yield rows(packer.add(some.column(0).to_pylist(), np.stack([x.to_numpy() for x in some.columns[1:]], 1)))
        yield rows(packer.close())

    return df.mapInArrow(run, "id long, bin_id long, offset long")


def conversation_demands(df: DataFrame, tokenizer: str, trained_roles: tuple[str, ...] = ("assistant",)) -> DataFrame:
    """conv_id, n_tokens, n_segments (turns), n_loss (tokens of trained roles): what ``pack_examples`` packs by.  A
    null text is one end token; the counts of a conversation with millions of turns are sums, never a list."""

    def count(batches):
        encode = encoder(tokenizer, 0)
        for b in batches:
            n = [len(x) // 4 for x in encode(b.column(1).to_pylist())]
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(2), pa.array(n, pa.int64())], names=["conv_id", "trained", "n"])

    turns = df.select(F.col("conv_id").cast("long").alias("conv_id"), F.col("text").cast("string").alias("text"), F.coalesce(F.col("role").isin(*trained_roles), F.lit(False)).alias("trained")).mapInArrow(count, "conv_id long, trained boolean, n long")
    return turns.groupBy("conv_id").agg(F.sum("n").alias("n_tokens"), F.count("*").alias("n_segments"), F.sum(F.when(F.col("trained"), F.col("n")).otherwise(0)).alias("n_loss"))
