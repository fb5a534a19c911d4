"""Exact removal of repeated word windows across a corpus, by recompression.

Every document is rewritten in rounds: maximal runs of one word become one symbol, then every adjacent pair of a
"left" and a "right" symbol becomes one symbol, a few times over.  A symbol's name is a 64-bit hash of what it
stands for, so all machines give the same name to the same content without asking each other, and equal substrings
have equal symbols inside, except near their ends.  For each symbol we track the stretch of words that its parse
depends on: where that stretch lies inside a window, the window's other occurrences hold the same symbol.

1. *Reveal.*  The names of all symbols are counted.  A window that holds a dependable symbol seen only once in the
   corpus can't be repeated.  All others are candidates, also those without any dependable symbol.
2. *Verify.*  The 64-bit hashes of the candidates' whole word sequences meet; each occurrence but the earliest
   (smaller doc_id, then earlier start) marks its words.
3. *Remove.*  Marked words go; the rest is joined by one space.

Names travel packed: a batch of documents sends each bucket of names one row with sorted names and positions, each
distinct name once, so a passage that a third of all documents share costs one entry for each batch, not for each
document.  No step holds more than a batch or a bucket, and both are sized from the input.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import zstandard
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rederive.llm import common as c

LEVELS = 3
_PACKED = "bucket long, batch long, blob binary"


def _pack(*arrays: np.ndarray) -> bytes:
    """Arrays behind each other, with a small table of types and lengths."""
    head = np.array([len(arrays), *(x for a in arrays for x in ("BHIQq".index(a.dtype.char if a.dtype.char in "BHIQq" else {"L": "Q", "l": "q"}[a.dtype.char]), len(a)))], np.int64)
    return b"".join([head.tobytes(), *(np.ascontiguousarray(a).tobytes() for a in arrays)])


def _unpack(blob: bytes) -> list[np.ndarray]:
    n = int(np.frombuffer(blob, np.int64, 1)[0])
    head, at, out = np.frombuffer(blob, np.int64, 2 * n, 8), 8 + 16 * n, []
    for kind, size in head.reshape(-1, 2):
        a = np.frombuffer(blob, np.dtype("BHIQq"[kind]), size, at)
        out.append(a)
        at += a.nbytes
    return out


def _gaps(pos: np.ndarray) -> np.ndarray:
    """Ascending positions as differences, in the smallest type that holds them."""
    d = np.diff(pos, prepend=0)
    top = int(d.max(initial=0))
    return d.astype(np.uint8 if top < 256 else np.uint16 if top < 65536 else np.uint32 if top < 1 << 32 else np.int64)


def _to_buckets(names: np.ndarray, pos: np.ndarray, kept_bits: int, buckets: int):
    """(bucket, blob) of names with their ascending positions; kept_bits of each name travel besides its bucket."""
    bucket = (names % np.uint64(buckets)).astype(np.int64)
    order = np.argsort(bucket, kind="stable")
    cut = np.searchsorted(bucket[order], np.arange(buckets + 1))
    for k in range(buckets):
        at = order[cut[k] : cut[k + 1]]
        if len(at):
            x = names[at]
            yield k, _pack(x if kept_bits == 64 else (x >> np.uint64(32)).astype(np.uint32), _gaps(pos[at]))


def _firsts(names: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Ascending indices of each name's first place, and how often that name is there."""
    _, first, count = np.unique(names, return_index=True, return_counts=True)
    order = np.argsort(first, kind="stable")
    return first[order], count[order]


def recompress(h: np.ndarray, first: np.ndarray, levels: int = LEVELS):
    """Symbols of documents whose word hashes lie behind each other in h; document d has words first[d] to
    first[d + 1].  Returns names, the slots [left, right) that each symbol's parse depends on, and each document's
    first slot: a slot is a word's index plus 1 plus its document's number, so that border slots lie between."""
    docs = len(first) - 1
    slot0 = first[:-1] + np.arange(docs) + 1
    n = len(h) + docs + 1
    name, border = np.zeros(n, np.uint64), np.zeros(n, bool)
    border[np.append(slot0 - 1, n - 1)] = True
    name[~border] = h
    # runs: a symbol depends on both neighbours being others
    new = np.ones(n, bool)
    new[1:] = (name[1:] != name[:-1]) | border[1:] | border[:-1]
    start = np.flatnonzero(new)
    end = np.append(start[1:], n)
    size, border = end - start, border[start]
    name = np.where(size > 1, c.mix(name[start] + size.astype(np.uint64) * np.uint64(0xA24BAED4963EE407)), name[start])
    left, right = start - 1, end + 1
    for level in range(levels):
        side = c.mix(name ^ np.uint64(0x5851F42D4C957F2D * (level + 1) & (1 << 64) - 1)) & np.uint64(1) > 0
        pair = np.zeros(len(name), bool)
        pair[:-1] = side[:-1] & ~side[1:] & ~border[:-1] & ~border[1:]
        second = np.zeros(len(name), bool)
        second[1:] = pair[:-1]
        alone = ~pair & ~second
        r, lft = right.copy(), left.copy()
        i = np.flatnonzero(alone & side)  # a left one: what follows isn't a right one
        i = i[i + 1 < len(name)]
        r[i] = np.maximum(r[i], right[i + 1])
        i = np.flatnonzero(alone & ~side)
        i = i[i > 0]
        lft[i] = np.minimum(lft[i], left[i - 1])
        i = np.flatnonzero(pair)
        r[i] = np.maximum(right[i], right[i + 1])
        lft[i] = np.minimum(left[i], left[i + 1])
        name[i] = c.mix(name[i] * np.uint64(0x9FB21C651E98DF25) + c.mix(name[i + 1] + np.uint64(level + 1)))
        keep = ~second
        name, left, right, border = name[keep], lft[keep], r[keep], border[keep]
    return name[~border], left[~border], right[~border], slot0


def _dependable(h, first, width):
    name, left, right, slot0 = recompress(h, first)
    ok = right - left <= width
    return name[ok], left[ok], right[ok], slot0


def _docs(table: pa.Table, kinds: int) -> tuple[np.ndarray, list[bytes], list[list[bytes]]]:
    """Documents of a range in ascending order of doc_id, one for each id, and their payloads of kinds 1 and up."""
    ids, kind = table["doc_id"].to_numpy(), table["kind"].to_numpy()
    load = table["payload"].to_pylist()
    order = sorted(range(len(ids)), key=lambda i: (ids[i], kind[i], load[i] if kind[i] == 0 else b""))
    out, texts, more = [], [], []
    for i in order:
        if kind[i] == 0:
            if not out or out[-1] != ids[i]:
                out.append(ids[i])
                texts.append(load[i])
                more.append([])
        else:
            more[-1].append(load[i])
    return np.array(out, np.int64), texts, more


def _doc_hashes(texts: list[bytes]):
    un = zstandard.ZstdDecompressor()
    raw = [un.decompress(t) if t else b"" for t in texts]
    hs, ss, es, firsts, at, base = [], [], [], [0], 0, 0
    group: list[bytes] = []

    def flush():
        nonlocal at, base
        if not group:
            return
        h, s, e, f, data = c.doc_words(pa.array(group, pa.large_binary()), None)
        hs.append(h)
        ss.append(s + base)
        es.append(e + base)
        firsts.extend((f[1:] + at).tolist())
        at += len(h)
        base += len(data)
        group.clear()

    size = 0
    for t in raw:
        if size + len(t) > 1_500_000:
            flush()
            size = 0
        group.append(t)
        size += len(t) + 1
    flush()
    z = np.zeros(0, np.int64)
    return (np.concatenate(hs) if hs else np.zeros(0, np.uint64)), (np.concatenate(ss) if ss else z), (np.concatenate(es) if es else z), np.array(firsts, np.int64), raw


def _rows(rows, schema) -> pa.Table:
    return pa.Table.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True) if rows else [[]] * len(schema), [f.type for f in schema], strict=True)], schema=schema)


_OUT = pa.schema([("bucket", pa.int64()), ("batch", pa.int64()), ("blob", pa.binary())])
_DOC = pa.schema([("range", pa.int64()), ("doc_id", pa.int64()), ("kind", pa.int32()), ("payload", pa.binary())])
_DOC_SQL = "range long, doc_id long, kind int, payload binary"


def substring_dedup(df: DataFrame, min_words: int = 20, id_col: str = "doc_id", text_col: str = "text", range_bytes: int = 4 << 20) -> DataFrame:
    """Remove every word that is covered by a window of min_words words whose sequence also starts earlier in the
    corpus (smaller id, or same document, earlier start).  Windows are judged on the input.

    Returns doc_id, n_words, n_removed, text (kept words joined by one space) and spans (removed word ranges, end
    exclusive).  A null or empty text has no words and gives an empty text.  Rows that repeat a doc_id count as one
    document (the text that sorts first in its packed form); rows with a null id are left out, since they have no
    place in the order.  Other columns are ignored.  An empty table gives an empty result."""
    df = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id is not null")
    ranges = max(1, 2 * c.input_bytes(df) // range_bytes)
    coarse = int(min(ranges, 2000))
    q = df.approxQuantile("doc_id", list(np.linspace(0, 1, coarse + 1)), 1 / (4 * coarse + 4))
    bounds = np.interp(np.linspace(0, 1, ranges + 1), np.linspace(0, 1, coarse + 1), q)[1:-1] if q else np.zeros(0)
    buckets = 2 * c.n_tasks(df)

    def compress(batches):
        z = zstandard.ZstdCompressor(level=1)
        for b in batches:
            ids = b.column(0).to_numpy()
            load = [z.compress(t) if t else b"" for t in b.column(1).cast(pa.binary()).to_pylist()]
            yield pa.RecordBatch.from_arrays([pa.array(np.searchsorted(bounds, ids, "right").astype(np.int64)), b.column(0), pa.array(np.zeros(len(ids), np.int32)), pa.array(load, pa.binary())], schema=_DOC)

    def reveal(batches):
        """Names of dependable symbols, and which of them were single in their batch."""
        part = TaskContext.get().partitionId()
        for k, b in enumerate(c.slices(batches, "text")):
            h, _, _, first, _ = c.doc_words(b.column(1), None)
            name, left, _, slot0 = _dependable(h, first, min_words)
            batch = part << 32 | k
            at, count = _firsts(name)
            single = np.zeros(len(name), np.uint8)
            single[at[count == 1]] = 1
            rows = []
            for seen, sel in ((0, count == 1), (1, count > 1)):
                # the second kind needs no answer: it says only that the name is there
                rows += [(k2, batch if not seen else -1, x) for k2, x in _to_buckets(name[at[sel]], at[sel], 32, buckets)]
            of = np.searchsorted(left, slot0 - 1, "left")
            rows.append((batch % buckets, batch, b"D" + _pack(b.column(0).to_numpy(), np.append(of, len(name)).astype(np.int64), np.packbits(single))))
            yield from _rows(rows, _OUT).to_batches()

    def answer(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        """Of a bucket's names, those that other batches hold too."""
        rows, names, batch, pos, sure = [], [], [], [], []
        for b, x in zip(t["batch"].to_pylist(), t["blob"].to_pylist(), strict=True):
            if x[:1] == b"D":
                rows.append((0, b, x))
                continue
            n, g = _unpack(x)
            names.append(n)
            pos.append(np.cumsum(g.astype(np.int64)))
            batch.append(np.full(len(n), b))
        if names:
            names, pos, batch = map(np.concatenate, (names, pos, batch))
            _, back, count = np.unique(names, return_inverse=True, return_counts=True)
            hit = np.flatnonzero((count[back] > 1) & (batch >= 0))
            hit = hit[np.lexsort((pos[hit], batch[hit]))]
            for part in np.split(hit, np.flatnonzero(np.diff(batch[hit])) + 1):
                if len(part):
                    rows.append((0, int(batch[part[0]]), b"P" + _pack(_gaps(pos[part]))))
        return _rows(rows, _OUT)

    def gather(t: pa.Table):
        docs, hits = None, []
        for x in t["blob"].to_pylist():
            if x[:1] == b"D":
                docs = _unpack(x[1:])
            else:
                hits.append(np.cumsum(_unpack(x[1:])[0].astype(np.int64)))
        return docs, np.concatenate(hits) if hits else np.zeros(0, np.int64)

    def unique_symbols(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        """For each document the bits of its dependable symbols that the corpus holds once."""
        (ids, of, bits), hits = gather(t)
        one = np.unpackbits(bits, count=int(of[-1])).astype(bool)
        one[hits] = False
        r = np.searchsorted(bounds, ids, "right")
        return _rows([(int(r[d]), int(ids[d]), 1, np.packbits(one[of[d] : of[d + 1]]).tobytes()) for d in range(len(ids))], _DOC)

    def verify(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        """Hashes of the candidate windows of a range of documents, each hash once, with its first start."""
        ids, texts, more = _docs(t, 1)
        h, _, _, first, _ = _doc_hashes(texts)
        name, left, right, slot0 = _dependable(h, first, min_words)
        of = np.append(np.searchsorted(left, slot0 - 1, "left"), len(name))
        one = np.zeros(len(name), bool)
        for d, loads in enumerate(more):
            n = of[d + 1] - of[d]
            bits = [np.unpackbits(np.frombuffer(x, np.uint8), count=n) for x in loads if len(x) * 8 >= n]
            if n and bits:
                one[of[d] : of[d + 1]] = np.minimum.reduce(bits) if len(bits) > 1 else bits[0]
        width = min_words
        kill = np.zeros(len(h) + len(ids) + 2 + width, np.int32)
        np.add.at(kill, np.maximum(right[one] - width, 0), 1)
        np.add.at(kill, left[one] + 1, -1)
        kill = np.cumsum(kill) > 0
        win = c.rolling(h, width)
        doc = np.repeat(np.arange(len(ids)), np.diff(first))
        start = np.arange(len(win))
        start = start[start + width <= first[doc[: len(win)] + 1]] if len(win) else start
        start = start[~kill[start + doc[start] + 1]] if len(start) else start
        win = win[start]
        at, _ = _firsts(win)
        later = np.ones(len(start), bool)
        later[at] = False
        r = int(key[0].as_py())
        rows = [(k, r, x) for k, x in _to_buckets(win[at], start[at], 64, buckets)]
        if len(start):
            rows.append((r % buckets, r, b"D" + _pack(ids, first, _gaps(start[later]))))
        return _rows(rows, _OUT)

    def later_ones(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        """Of a bucket's windows, all but each hash's earliest."""
        rows, names, batch, pos = [], [], [], []
        for b, x in zip(t["batch"].to_pylist(), t["blob"].to_pylist(), strict=True):
            if x[:1] == b"D":
                rows.append((0, b, x))
                continue
            n, g = _unpack(x)
            names.append(n)
            pos.append(np.cumsum(g.astype(np.int64)))
            batch.append(np.full(len(n), b))
        if names:
            names, pos, batch = map(np.concatenate, (names, pos, batch))
            order = np.lexsort((batch, names))
            hit = order[1:][names[order[1:]] == names[order[:-1]]]
            hit = hit[np.lexsort((pos[hit], batch[hit]))]
            for part in np.split(hit, np.flatnonzero(np.diff(batch[hit])) + 1):
                if len(part):
                    rows.append((0, int(batch[part[0]]), b"P" + _pack(_gaps(pos[part]))))
        return _rows(rows, _OUT)

    def spans(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        (ids, first, gaps), hits = gather(t)
        start = np.concatenate([hits, np.cumsum(gaps.astype(np.int64))])
        diff = np.zeros(int(first[-1]) + 1, np.int32)
        np.add.at(diff, start, 1)
        np.add.at(diff, start + min_words, -1)
        gone = np.cumsum(diff[:-1]) > 0
        doc = np.repeat(np.arange(len(ids)), np.diff(first))
        edge = np.ones(len(gone), bool)
        edge[1:] = (gone[1:] != gone[:-1]) | (doc[1:] != doc[:-1])
        a = np.flatnonzero(edge)
        b = np.append(a[1:], len(gone))
        a, b = a[gone[a]], b[gone[a]]
        rows, d = [], doc[a]
        for part in np.split(np.arange(len(a)), np.flatnonzero(np.diff(d)) + 1):
            if len(part):
                k = d[part[0]]
                rows.append((int(key[0].as_py()), int(ids[k]), 1, np.stack([a[part] - first[k], b[part] - first[k]], 1).astype(np.int64).tobytes()))
        return _rows(rows, _DOC)

    done = pa.schema([("doc_id", pa.int64()), ("n_words", pa.int64()), ("n_removed", pa.int64()), ("text", pa.string()), ("spans", pa.list_(pa.struct([("start", pa.int64()), ("end", pa.int64())])))])

    def remove(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        ids, texts, more = _docs(t, 1)
        _, s, e, first, raw = _doc_hashes(texts)
        rows = []
        for d, text in enumerate(raw):
            n = int(first[d + 1] - first[d])
            keep = text.split()
            assert len(keep) == n
            cut = [np.frombuffer(x, np.int64).reshape(-1, 2).tolist() for x in more[d]]
            cut = cut[0] if cut else []
            for lo, hi in reversed(cut):
                del keep[lo:hi]
            rows.append((int(ids[d]), n, n - len(keep), b" ".join(keep).decode(), [{"start": lo, "end": hi} for lo, hi in cut]))
        return _rows(rows, done)

    text = df.mapInArrow(compress, _DOC_SQL)
    single = df.mapInArrow(reveal, _PACKED).groupBy("bucket").applyInArrow(answer, _PACKED).groupBy("batch").applyInArrow(unique_symbols, _DOC_SQL)
    cut = text.union(single).groupBy("range").applyInArrow(verify, _PACKED).groupBy("bucket").applyInArrow(later_ones, _PACKED).groupBy("batch").applyInArrow(spans, _DOC_SQL)
    return text.union(cut).groupBy("range").applyInArrow(remove, "doc_id long, n_words long, n_removed long, text string, spans array<struct<start:long,end:long>>")
