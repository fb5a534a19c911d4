"""Near-duplicate vectors by an epsilon grid order join, exact in double precision.

Unit vectors within a cosine of t lie within epsilon = sqrt(2 - 2t) of each other.  They are turned onto their principal
axes, which keeps distances, and sorted by their grid cells of side epsilon on the leading axes, lexicographically.
Blocks of neighbours in that order get bounding boxes.  The order is cut into tiles of blocks; two tiles are joined
recursively: a pair of intervals whose boxes are more than epsilon apart is skipped, else the longer one is halved
until single blocks are left, whose cosines are one matrix product.

In many dimensions most boxes lie near each other, so most pairs of tiles meet.  The tiles are therefore never dealt out
by a shuffle: they are stored once, and a task reads two stretches of them from the store.  Disk stays in proportion to the
table; the products alone grow with its square where boxes rule nothing out.

Equal vectors are one class first, with a count.  A task sends no pairs: only, for each vector, the number of its links
and the least vector of its group within what the task has compared, so that groups of thousands of near copies cost
rows in proportion to their members.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rederive.llm import common as c

BLOCK = 256
#: Bytes of a tile's vectors as doubles, unless its one block has more.
TILE_BYTES = 1 << 20
#: Rows of links that a task folds at a time, and tiles that it keeps prepared.
FOLD, KEPT_TILES = 1 << 20, 32
AXES = 12


def _unit(rows: np.ndarray) -> np.ndarray:
    x = rows.astype(np.float64)
    # scaled first, so that squares neither overflow nor vanish
    x /= np.abs(x).max(1, keepdims=True)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def _matrix(col: pa.Array, dim: int) -> np.ndarray:
    if isinstance(col, pa.ChunkedArray):
        col = col.combine_chunks()
    return col.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def _axes(vectors: DataFrame, dim: int) -> np.ndarray:
    """Principal axes, from sums that each task makes of all its vectors."""

    def sums(batches):
        n, s, q = 0, np.zeros(dim), np.zeros((dim, dim))
        for b in batches:
            if b.num_rows:
                x = _unit(_matrix(b.column(0), dim))
                n, s, q = n + len(x), s + x.sum(0), q + x.T @ x
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(dim * dim + dim + 1)), pa.array(np.concatenate([[n], s, q.ravel()]))], names=["k", "v"])

    got = vectors.select("v").mapInArrow(sums, "k long, v double").groupBy("k").agg(F.sum("v").alias("v")).toPandas().sort_values("k")["v"].to_numpy()
    n, s, q = got[0], got[1 : dim + 1], got[dim + 1 :].reshape(dim, dim)
    _, axes = np.linalg.eigh(q / max(n, 1) - np.outer(s, s) / max(n, 1) ** 2)
    return axes[:, ::-1].copy()


def _gap(lo_a, hi_a, lo_b, hi_b) -> np.ndarray:
    """Squared distances between boxes."""
    d = np.maximum(0, np.maximum(lo_a - hi_b, lo_b - hi_a))
    return (d * d).sum(-1)


def near_blocks(a_lo, a_hi, b_lo, b_hi, reach: float, same: bool) -> list[tuple[int, int]]:
    """Pairs of blocks of two sequences that may hold a link, by recursion over intervals.  same: the sequences are
    one, and each pair is wanted once."""
    out = []
    stack = [(0, len(a_lo), 0, len(b_lo))]
    while stack:
        i, j, k, m = stack.pop()
        if same and m <= i:
            continue
        if _gap(a_lo[i:j].min(0), a_hi[i:j].max(0), b_lo[k:m].min(0), b_hi[k:m].max(0)) > reach:
            continue
        if j - i == 1 and m - k == 1:
            if not same or i <= k:
                out.append((i, k))
        elif j - i >= m - k:
            h = (i + j) // 2
            stack += [(i, h, k, m), (h, j, k, m)]
        else:
            h = (k + m) // 2
            stack += [(i, j, k, h), (i, j, h, m)]
    return out


def _groups(link: np.ndarray, ids_a: np.ndarray, ids_b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The least id that each row and each column reaches through the links of one block pair."""
    a, b = ids_a.copy(), ids_b.copy()
    top = np.iinfo(np.int64).max
    while True:
        b2 = np.minimum(b, np.where(link, a[:, None], top).min(0))
        a2 = np.minimum(a, np.where(link, b2[None, :], top).min(1))
        if (a2 == a).all() and (b2 == b).all():
            return a, b
        a, b = a2, b2


def _fold(rep: np.ndarray, low: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """One row for each rep: the least id that it reaches by the rows (rep, low), and the sum of its n."""
    ids = np.unique(np.concatenate([rep, low]))
    u, v = np.searchsorted(ids, rep), np.searchsorted(ids, low)
    least = np.arange(len(ids))
    while True:
        m, new = np.minimum(least[u], least[v]), least.copy()
        for at in (u, v, least[u], least[v]):
            np.minimum.at(new, at, m)
        new = new[new]
        if (new == least).all():
            break
        least = new
    own, back = np.unique(u, return_inverse=True)
    total = np.zeros(len(own), np.int64)
    np.add.at(total, back, n)
    return ids[own], ids[least[own]], total


def cosine_links(df: DataFrame, threshold: float = 0.95, id_col: str = "vec_id", vector_col: str = "embedding", block: int = BLOCK) -> DataFrame:
    """vec_id, n_links (other rows at a cosine of at least the threshold), component_id (the least vec_id reachable by
    links) and kept (it is that one), for every row of df whatever its other columns.

    Vectors that are null, empty, all zero or hold a null or a non-finite number link with nothing, nor do vectors
    of different lengths with each other.  Rows that repeat a vec_id count as rows: each is linked to its twin if
    their vectors are.  An empty table gives an empty result."""
    spark = df.sparkSession
    rows = df.select(F.col(id_col).cast("long").alias("vec_id"), F.col(vector_col).alias("v"))
    fine = "v is not null and size(v) > 0 and forall(v, x -> x is not null and not isnan(x) and abs(x) < double('infinity')) and exists(v, x -> x <> 0)"
    rows = rows.withColumn("ok", F.coalesce(F.expr(fine), F.lit(False)) & F.col("vec_id").isNotNull())
    # a class is named by 128 bits of hash, so that only the tiles hold vectors
    named = rows.where("ok").withColumns({"h": F.xxhash64("v"), "g": F.xxhash64(F.lit(1), "v")})
    dims = [r["d"] for r in named.select(F.size("v").alias("d")).distinct().collect()]
    parts = [_join(named.where(F.size("v") == d), d, threshold, block) for d in sorted(dims)]
    links = None
    for p in parts:
        links = p if links is None else links.union(p)
    if links is None:
        links = spark.createDataFrame([], "rep long, low long, n long")
    links = c.staged(links, "links")
    comp = c.components(links.where("low < rep"), "rep", "low")
    count = links.groupBy("rep").agg(F.sum("n").alias("others"))
    classes = named.groupBy("h", "g").agg(F.min("vec_id").alias("rep"), F.count("*").alias("n"))
    own = classes.join(count, "rep", "left").join(comp.withColumnRenamed("node", "rep"), "rep", "left").select("h", "g", "n", F.coalesce("others", F.lit(0)).alias("others"), F.coalesce("component", "rep").alias("c"))
    out = named.select("vec_id", "h", "g").join(own, ["h", "g"]).select("vec_id", (F.col("others") + F.col("n") - 1).alias("n_links"), F.col("c").alias("component_id"))
    out = out.union(rows.where("not ok").select("vec_id", F.lit(0).cast("long"), F.col("vec_id")))
    return out.withColumn("kept", F.col("vec_id") == F.col("component_id"))


def _join(named: DataFrame, dim: int, threshold: float, block: int) -> DataFrame:
    """rep, low, n: for each class and task with a link, the links of other classes' rows and the least class."""
    eps = float(np.sqrt(2 - 2 * threshold)) * (1 + 1e-9) + 1e-9
    axes, lead = _axes(named, dim), min(AXES, dim)
    classes = named.groupBy("h", "g").agg(F.first("v").alias("v"), F.min("vec_id").alias("rep"), F.count("*").alias("n")).select("v", "rep", "n")
    total = named.count()
    tile_blocks = max(1, TILE_BYTES // (block * dim * 8))
    tiles_sql = "tile long, lo array<double>, hi array<double>, sizes binary, los binary, his binary, rep binary, n binary, v binary"
    types = {"long": pa.int64(), "binary": pa.binary(), "array<double>": pa.list_(pa.float64())}
    tiles_schema = pa.schema([(x.split()[0], types[x.split()[1]]) for x in tiles_sql.split(", ")])

    def keyed(batches):
        for b in batches:
            if b.num_rows:
                x = _unit(_matrix(b.column(0), dim)) @ axes[:, :lead]
                cell = (np.floor(x / eps) + 64).clip(0, 127).astype(np.uint8)
                yield pa.RecordBatch.from_arrays([pa.array([r.tobytes() for r in cell], pa.binary()), *b.columns], names=["key", "v", "rep", "n"])

    kind = named.schema["v"].dataType.simpleString()
    order = classes.mapInArrow(keyed, f"key binary, v {kind}, rep long, n long")
    tasks = max(1, min(c.n_tasks(named, 8 << 20), total // (block * tile_blocks) + 1))
    order = order.repartitionByRange(tasks, "key", "rep").sortWithinPartitions("key", "rep")

    def cut(batches):
        part, no, held, size = TaskContext.get().partitionId(), 0, [], 0

        def pack():
            t = pa.Table.from_batches(held)
            v = _matrix(t["v"], dim)
            x, at = _unit(v) @ axes, np.arange(0, len(v), block)
            lo, hi = np.minimum.reduceat(x, at), np.maximum.reduceat(x, at)
            sizes = np.diff(np.append(at, len(v)))
            row = (part << 32 | no, lo.min(0), hi.max(0), *(y.tobytes() for y in (sizes, lo, hi, t["rep"].to_numpy(), t["n"].to_numpy(), v)))
            return pa.RecordBatch.from_arrays([pa.array([z], f.type) for z, f in zip(row, tiles_schema, strict=True)], schema=tiles_schema)

        for b in batches:
            while b.num_rows:
                take = min(b.num_rows, block * tile_blocks - size)
                held.append(b.slice(0, take))
                size, b = size + take, b.slice(take)
                if size == block * tile_blocks:
                    yield pack()
                    held, size, no = [], 0, no + 1
        if size:
            yield pack()

    # small row groups: a reader holds whole ones
    tiles = c.staged(order.mapInArrow(cut, tiles_sql), "tiles", **{"parquet.block.size": str(8 << 20)})
    names = tiles.columns
    left, right = (tiles.select(*(F.col(x).alias(f"{side}_{x}") for x in names)) for side in "ab")
    square = "(s, i) -> s + pow(greatest(0D, a_lo[i] - b_hi[i], b_lo[i] - a_hi[i]), 2)"
    near = F.expr(f"a_tile <= b_tile and aggregate(sequence(0, {dim - 1}), 0D, {square}) <= {eps * eps!r}D")
    # no shuffle: each pair of stretches is a task that reads both from the store
    met = left.hint("shuffle_replicate_nl").join(right, near).select(*(f"{side}_{x}" for side in "ab" for x in names if x not in ("lo", "hi")))
    single = np.dtype(np.float32 if "float" in kind else np.float64)
    out = pa.schema([("rep", pa.int64()), ("low", pa.int64()), ("n", pa.int64())])
    #: What single precision may lose of a cosine, with room to spare.
    loose = threshold - (dim + 8) * 2.0**-22

    def join(batches):
        ready: dict[int, tuple] = {}
        rep, low, n, size = [], [], [], 0

        def tile(cols: list, r: int) -> tuple:
            name = cols[0][r].as_py()
            if name not in ready:
                if len(ready) >= KEPT_TILES:
                    ready.pop(next(iter(ready)))
                sizes, los, his, reps, ns, v = (np.frombuffer(col[r].as_buffer(), t) for col, t in zip(cols[1:], (np.int64, np.float64, np.float64, np.int64, np.int64, single), strict=True))
                v = v.reshape(-1, dim).copy()
                unit, at = _unit(v), np.cumsum(sizes)[:-1]
                blocks = list(zip(*(np.split(y, at) for y in (reps.copy(), ns.copy(), unit, unit.astype(np.float32), v)), strict=True))
                ready[name] = los.reshape(-1, dim).copy(), his.reshape(-1, dim).copy(), blocks
            return ready[name]

        def folded():
            return pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in _fold(*(np.concatenate(x) for x in (rep, low, n)))], schema=out)

        def add(r, lo, count):
            nonlocal size
            rep.append(r)
            low.append(lo)
            n.append(count)
            size += len(r)

        for batch in batches:
            for r in range(batch.num_rows):
                half = batch.num_columns // 2
                same = batch.column(0)[r].as_py() == batch.column(half)[r].as_py()
                (lo_a, hi_a, left), (lo_b, hi_b, right) = tile(batch.columns[:half], r), tile(batch.columns[half:], r)
                for i, k in near_blocks(lo_a, hi_a, lo_b, hi_b, eps * eps, same):
                    (ra, na, ua, fa, va), (rb, nb, ub, fb, vb) = left[i], right[k]
                    likely = fa @ fb.T
                    if same and i == k:
                        np.fill_diagonal(likely, -1)
                    if likely.max() < loose:
                        continue
                    cos = ua @ ub.T
                    link = cos >= threshold
                    for p, q in np.argwhere(np.abs(cos - threshold) < 1e-12 * dim):
                        # too close to call by unit vectors: by the formula itself
                        x, y = va[p].astype(float), vb[q].astype(float)
                        link[p, q] = x @ y / (np.sqrt(x @ x) * np.sqrt(y @ y)) >= threshold
                    if same and i == k:
                        np.fill_diagonal(link, False)
                    if not link.any():
                        continue
                    a, b = _groups(link, ra, rb)
                    at = np.flatnonzero(link.any(1))
                    add(ra[at], a[at], (link[at] * nb).sum(1))
                    if not (same and i == k):
                        at = np.flatnonzero(link.any(0))
                        add(rb[at], b[at], (link[:, at] * na[:, None]).sum(0))
                if size >= FOLD:
                    yield folded()
                    rep, low, n, size = [], [], [], 0
        if size:
            yield folded()

    return met.mapInArrow(join, "rep long, low long, n long")
