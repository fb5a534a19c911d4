"""Documents whose sets of word 5-grams have a Jaccard similarity of 0.8 or more, by PartEnum signatures; exact.

Sets are dealt into bands of sizes [l, l / 0.8]; a pair at the threshold lies in one band or in two adjacent ones, so
each set takes part in its own band and the next.  In a band whose largest set has R members, a pair differs in at most
k = 2R/9 members.  The domain of members is cut by a hash into n1 = k/2 + b + 1 cells; if all but b cells differed in
two members or more, the pair would differ in more than k.  So at least b + 1 cells differ in one member at most, and of
the three parts that a second hash makes of such a cell, leaving out one part makes the rest equal: the hash of a cell
without one of its parts is a signature, and any such pair shares one.

Empty projections would be shared by strangers and are never sent.  The guarantee stands without them: a cell all of
whose members fall into one part is cut again by another hash, as often as needed, and a signature names its cell and what
is left of it but neither cut nor part, so sets that were cut differently often meet all the same; and a set with more
than b cells of fewer than two members adds the signatures of another seed.  Two sets all of whose good cells have nothing
in common have at most one member in each of these, so both go on to that seed.

Equal sets are one class from the start.  Signatures travel packed by buckets.  The sets that share one are compared
with the least of them, their leader: by small sketches first, which rule out most strangers and lose no link.  Where a leader's partners then lie in several components, these are compared with
one another in blocks; a block returns one link for two components, so rows grow with the sets and not with their pairs.
Only sets with a candidate are read again, and each comparison is exact.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from rederive.llm import common as c
from rederive.llm.substring_dedup import _gaps, _pack, _unpack

SHINGLE = 5
PARTS = 3
#: Numbers of 8 bytes up to which a side is broadcast; beyond it the join shuffles.
BROADCAST_IDS = 4_000_000
#: Members of a leader that one task compares with it.
CHUNK = 512
#: Members of all the sets of a block, where a leader's partners are compared with one another.
LOAD = 1_000_000
#: Counters of a set's sketch.
SLOTS = 128


def _bands(top: int) -> np.ndarray:
    """Upper ends of the bands, from sizes 4 to 5 on, beyond top."""
    out = [3, 5]
    while out[-1] <= top:
        out.append((out[-1] + 1) * 5 // 4)
    return np.array([*out, (out[-1] + 1) * 5 // 4], np.int64)


def shingle_sets(texts) -> tuple[np.ndarray, np.ndarray]:
    """Members of each text's set in ascending order, one text behind the other, and each text's first member."""
    h, _, _, first, _ = c.doc_words(texts)
    n = np.diff(first)
    e = c.rolling(h, SHINGLE)
    doc = np.repeat(np.arange(len(n)), n)
    at = np.arange(len(e))
    inside = at + SHINGLE <= first[doc[: len(e)] + 1] if len(e) else np.zeros(0, bool)
    e, doc = e[inside], doc[: len(e)][inside]
    # a text of fewer words is one member as a whole
    few = np.flatnonzero((n > 0) & (n < SHINGLE))
    if len(few):
        short = np.array([int(c.mix((h[first[d] : first[d + 1]] * c.mix(np.arange(1, n[d] + 1, dtype=np.uint64))).sum(keepdims=True) + n[d].astype(np.uint64))[0]) for d in few], np.uint64)
        e, doc = np.concatenate([e, short]), np.concatenate([doc, few])
    order = np.lexsort((e, doc))
    e, doc = e[order], doc[order]
    new = np.ones(len(e), bool)
    new[1:] = (e[1:] != e[:-1]) | (doc[1:] != doc[:-1])
    e, doc = e[new], doc[new]
    return e, np.searchsorted(doc, np.arange(len(n) + 1))


def signatures(e: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Signatures of sets, and the set of each."""
    size = np.diff(first)
    ends = _bands(int(size.max(initial=0)))
    band = np.searchsorted(ends, size)
    doc = np.repeat(np.arange(len(size)), size)
    sigs, owners = [], []
    for ahead in (0, 1):
        high = ends[np.minimum(band + ahead, len(ends) - 1)]
        k = 2 * high // 9
        spare = np.where(k < 4, 0, 1 + k // 32)
        cells = k // 2 + spare + 1
        # sets of fewer than four members have no others that are similar enough, only equal ones
        live, seed = (k > 0) & (size > 3), 0
        while live.any():
            on = live[doc]
            x, d = e[on], doc[on]
            use = np.where(live, cells, 0)
            base = np.cumsum(use) - use
            total = int(use.sum())
            tag = (seed << 8) + 1
            spot = c.mix(x ^ np.uint64(tag * 0x9E3779B97F4A7C15 & (1 << 64) - 1) ^ high[d].astype(np.uint64) << np.uint64(20))
            cell = base[d] + (spot >> np.uint64(24)).astype(np.int64) % cells[d]
            owner = np.repeat(np.arange(len(size)), use)
            name = c.mix(high[owner].astype(np.uint64) << np.uint64(32) ^ (np.arange(total) - base[owner]).astype(np.uint64) ^ np.uint64((seed & 255) << 56))
            small = np.bincount(owner[np.bincount(cell, minlength=total) < 2], minlength=len(size))
            level = 0
            while len(x):
                part = (c.mix(x + np.uint64((level + 1) * 0xD6E8FEB86659FD93 + tag & (1 << 64) - 1)) >> np.uint64(33)).astype(np.int64) % PARTS
                count = np.bincount(cell * PARTS + part, minlength=total * PARTS).reshape(-1, PARTS)
                sums = np.zeros(total * PARTS, np.uint64)
                np.add.at(sums, cell * PARTS + part, c.mix(x))
                sums = sums.reshape(-1, PARTS)
                whole, members = sums.sum(1, dtype=np.uint64), count.sum(1)
                for p in range(PARTS):
                    at = np.flatnonzero(members > count[:, p])
                    sigs.append(c.mix(whole[at] - sums[at, p] + c.mix(name[at])))
                    owners.append(owner[at])
                again = (count.max(1) == members) & (members > 1)
                keep = again[cell]
                x, cell, level = x[keep], cell[keep], level + 1
            live = live & (small > spare)
            seed += 1
    if not sigs:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return np.concatenate(sigs), np.concatenate(owners)


def _near(ids: DataFrame, values: str = "1") -> DataFrame:
    """ids, to be broadcast if there are few enough of them; values: SQL for the numbers that a row holds."""
    few = ids.limit(BROADCAST_IDS + 1).agg(F.coalesce(F.sum(F.expr(values)), F.lit(0))).first()[0] <= BROADCAST_IDS
    return F.broadcast(ids) if few else ids


_BLOBS = pa.schema([("bucket", pa.int64()), ("blob", pa.binary())])


def _send(reps: DataFrame, buckets: int) -> DataFrame:
    """Packed signatures by bucket: 40 bits of each (besides its bucket) and the differences of ascending ids."""

    def run(batches):
        for b in batches:
            for some in c.slices([b], "text", 1_500_000):
                ids = some.column(0).to_numpy()
                order = np.argsort(ids)
                sig, own = signatures(*shingle_sets(some.column(1).take(pa.array(order))))
                ids = ids[order]
                bucket = (sig % np.uint64(buckets)).astype(np.int64)
                order = np.lexsort((own, bucket))
                cut = np.searchsorted(bucket[order], np.arange(buckets + 1))
                sig, own, rows = sig[order], ids[own[order]], []
                for k in range(buckets):
                    s = sig[cut[k] : cut[k + 1]]
                    if len(s):
                        o = own[cut[k] : cut[k + 1]]
                        rows.append((k, _pack(o[:1], _gaps(o - o[0]), (s >> np.uint64(32)).astype(np.uint32), (s >> np.uint64(24)).astype(np.uint8))))
                yield from pa.Table.from_arrays([pa.array(x, t) for x, t in zip(zip(*rows, strict=True) if rows else [[], []], _BLOBS.types, strict=True)], schema=_BLOBS).to_batches()

    return reps.mapInArrow(run, "bucket long, blob binary")


_PAIR = pa.schema([("u", pa.int64()), ("v", pa.int64())])


def _meet(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
    """Of a bucket, each set of ids that share a signature as pairs of its least id and another, each once."""
    sig, ids = [], []
    for x in t["blob"].to_pylist():
        base, gaps, hi, lo = _unpack(x)
        ids.append(base[0] + np.cumsum(gaps.astype(np.int64)))
        sig.append(hi.astype(np.int64) << 8 | lo)
    sig, ids = np.concatenate(sig), np.concatenate(ids)
    order = np.lexsort((ids, sig))
    sig, ids = sig[order], ids[order]
    start = np.flatnonzero(np.append(True, sig[1:] != sig[:-1]))
    least = np.repeat(ids[start], np.diff(np.append(start, len(sig))))
    u, v = least[least < ids], ids[least < ids]
    order = np.lexsort((v, u))
    u, v = u[order], v[order]
    new = np.ones(len(u), bool)
    new[1:] = (u[1:] != u[:-1]) | (v[1:] != v[:-1])
    return pa.table({"u": u[new], "v": v[new]}, schema=_PAIR)


def sketches(e: np.ndarray, first: np.ndarray) -> np.ndarray:
    """Members of each set in each of SLOTS parts of the domain, 255 at most."""
    doc = np.repeat(np.arange(len(first) - 1), np.diff(first))
    part = (c.mix(e ^ np.uint64(77)) >> np.uint64(57)).astype(np.int64)
    return np.minimum(np.bincount(doc * SLOTS + part, minlength=(len(first) - 1) * SLOTS), 255).astype(np.uint8).reshape(-1, SLOTS)


def _may_link(a: np.ndarray, n: np.ndarray, b: np.ndarray, m: np.ndarray, threshold: int) -> np.ndarray:
    """Whether sets of sizes n and m with sketches a and b may be similar enough.  Lossless: sets at the threshold differ in
    a ninth (at 80) of their sizes' sum at most, and so in no more over the parts of any partition."""
    return (100 + threshold) * np.abs(a.astype(np.int16) - b).sum(-1, dtype=np.int64) <= (100 - threshold) * (n + m)


def _matrix(col) -> np.ndarray:
    return np.frombuffer(b"".join(col.to_pylist()), np.uint8).reshape(-1, SLOTS)


def _likely(star: DataFrame, known: DataFrame, threshold: int) -> DataFrame:
    """The pairs whose sketches don't rule them out."""

    def sift(batches):
        for b in batches:
            ok = _may_link(_matrix(b.column("k1")), b.column("n1").to_numpy(), _matrix(b.column("k2")), b.column("n2").to_numpy(), threshold)
            yield pa.RecordBatch.from_arrays([b.column("u"), b.column("v")], schema=_PAIR).filter(pa.array(ok))

    side = lambda x, i: known.select(F.col("node").alias(x), F.col("n").alias(f"n{i}"), F.col("sketch").alias(f"k{i}"))
    return star.join(side("u", 1), "u").join(side("v", 2), "v").mapInArrow(sift, "u long, v long").distinct()


def _sets_to(docs: DataFrame, meets: DataFrame, fields: list[str]) -> DataFrame:
    """meets: doc_id and the fields (longs) of a task that its set goes to.  Rows: the fields, doc_id, members."""
    tasks = meets.groupBy("doc_id").agg(F.collect_list(F.struct(*fields)).alias("t")).select("doc_id", *(F.col(f"t.{f}").alias(f) for f in fields))
    tasks = c.staged(tasks, "tasks")
    schema = pa.schema([*((f, pa.int64()) for f in fields), ("doc_id", pa.int64()), ("members", pa.binary())])

    def deal(batches):
        for b in batches:
            for some in c.slices([b], "text"):
                ids = some.column("doc_id").to_pylist()
                e, first = shingle_sets(some.column("text"))
                lists = [some.column(f).to_pylist() for f in fields]
                for i in range(len(ids)):
                    blob = e[first[i] : first[i + 1]].tobytes()
                    for at in range(0, len(lists[0][i]), 256):
                        part = [x[i][at : at + 256] for x in lists]
                        n = len(part[0])
                        yield pa.RecordBatch.from_arrays([*(pa.array(x, pa.int64()) for x in part), pa.array([ids[i]] * n, pa.int64()), pa.array([blob] * n, pa.binary())], schema=schema)

    wanted = docs.join(_near(tasks, f"1 + {len(fields)} * size({fields[0]})"), "doc_id").select("doc_id", "text", *fields)
    return wanted.mapInArrow(deal, ", ".join(f"{f} long" for f in fields) + ", doc_id long, members binary")


def _links(docs: DataFrame, pairs: DataFrame, threshold: int) -> DataFrame:
    """Of the pairs u, v those whose sets are similar enough: each leader u meets its partners in chunks."""
    pairs = pairs.join(pairs.groupBy("u").agg(F.ceil(F.count("*") / CHUNK).alias("k")), "u").select("u", "v", F.pmod(F.xxhash64("v"), "k").alias("s"))
    pairs = c.staged(pairs, "pairs")
    meets = pairs.select(F.col("v").alias("doc_id"), "u", "s").union(pairs.select(F.col("u").alias("doc_id"), "u", "s").distinct())

    def compare(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        u = key[0].as_py()
        sets = dict(zip(t["doc_id"].to_pylist(), t["members"].to_pylist(), strict=True))
        mine = np.frombuffer(sets.pop(u), np.uint64)
        good = []
        for v, x in sets.items():
            x = np.frombuffer(x, np.uint64)
            if min(len(mine), len(x)) * 100 >= threshold * max(len(mine), len(x)):
                at = np.searchsorted(mine, x)
                at[at == len(mine)] = 0
                both = int((mine[at] == x).sum())
                if 100 * both >= threshold * (len(mine) + len(x) - both):
                    good.append(v)
        return pa.table({"u": pa.array([u] * len(good), pa.int64()), "v": pa.array(good, pa.int64())}, schema=_PAIR)

    return _sets_to(docs, meets, ["u", "s"]).groupBy("u", "s").applyInArrow(compare, "u long, v long")


def _joints(base: list, probe: list, within: bool, threshold: int) -> list[tuple[int, int]]:
    """Links that join different components among (id, component, members): of each probe with the base, and if
    `within` with the other probes.  Of many links between two components only one."""
    base = base + probe if within else base
    if not base or not probe:
        return []
    n = np.array([len(x) for _, _, x in base])
    kinds, place = np.unique(np.concatenate([x for _, _, x in base]), return_inverse=True)
    first = np.cumsum(n) - n
    names, comp = np.unique([x for _, x, _ in [*base, *probe]], return_inverse=True)
    root = np.arange(len(names))
    own, out = comp[: len(base)], []
    for (i, _, mine), k in zip(probe, comp[len(base) :], strict=True):
        here = np.zeros(len(kinds) + 1, bool)
        at = np.searchsorted(kinds, mine)
        here[at[kinds[np.minimum(at, len(kinds) - 1)] == mine]] = True
        both = np.add.reduceat(here[place], first, dtype=np.int64)
        others = np.flatnonzero((100 * both >= threshold * (n + len(mine) - both)) & (root[own] != root[k]))
        for r in np.unique(root[own[others]]):
            b = others[np.argmax(root[own[others]] == r)]
            out.append((min(i, base[b][0]), max(i, base[b][0])))
        if len(others):
            root[np.isin(root, root[own[others]])] = root[k]
    return out


def _across(docs: DataFrame, star: DataFrame, comp: DataFrame, known: DataFrame, threshold: int) -> DataFrame | None:
    """Links between components that a leader's partners fall into; None if all are in one.  The leader itself has met
    all of them.

    The leader's largest component is dealt in blocks, what is outside it in others, each of about LOAD members, and
    each block of the one meets each of the other: first by sketches, then, of what these leave, by whole sets; a task
    returns at most one link for each component it holds."""
    spread = star.withColumnRenamed("v", "node").join(_near(comp, "2"), "node", "left").select("u", "node", F.coalesce("component", "node").alias("c"))
    wide = spread.groupBy("u").agg(F.min("c").alias("lo"), F.max("c").alias("hi")).where("lo < hi").select("u")
    rows = c.staged(spread.join(wide, "u").join(known, "node"), "open")
    if rows.isEmpty():
        return None
    parts = rows.groupBy("u", "c").agg(F.sum("n").alias("w"))
    plan = parts.groupBy("u").agg(F.max(F.struct("w", "c")).alias("x"), F.sum("w").alias("all"))
    plan = plan.select("u", F.col("x.c").alias("main"), F.ceil(F.col("x.w") / LOAD).alias("bm"), F.ceil((F.col("all") - F.col("x.w")) / LOAD).alias("bo"))
    dealt = rows.join(plan, "u").withColumn("h", F.xxhash64("node"))
    many = dealt.where("c = main").select("u", "node", "c", "n", "sketch", F.lit(0).alias("kind"), F.expr("pmod(h, bm)").alias("i"), F.explode(F.expr("sequence(0L, bo - 1)")).alias("j"), F.lit(0).alias("side"))
    few = dealt.where("c <> main").withColumn("k", F.expr("pmod(h, bo)"))
    cross = few.select("u", "node", "c", "n", "sketch", F.lit(0).alias("kind"), F.explode(F.expr("sequence(0L, bm - 1)")).alias("i"), F.col("k").alias("j"), F.lit(1).alias("side"))
    among = few.select("u", "node", "c", "n", "sketch", "k", F.explode(F.expr("sequence(0L, bo - 1)")).alias("m")).where("k <> m")
    among = among.select("u", "node", "c", "n", "sketch", F.lit(1).alias("kind"), F.least("k", "m").alias("i"), F.greatest("k", "m").alias("j"), F.expr("if(k < m, 0, 1)").alias("side"))
    meets = many.union(cross).union(among).withColumnRenamed("node", "doc_id")
    fields = ["u", "kind", "i", "j", "side", "c"]
    meets = meets.select("doc_id", *(F.col(x).cast("long").alias(x) for x in fields), "n", "sketch")
    columns = pa.schema([(x, pa.int64()) for x in ["doc_id", *fields]])

    def sift(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        k, n, comp_, side = _matrix(t["sketch"]), t["n"].to_numpy(), t["c"].to_numpy(), t["side"].to_numpy()
        within = key[1].as_py() == 0 and key[2].as_py() == 0
        base, keep = np.flatnonzero((side == 0) | within), np.zeros(len(n), bool)
        for p in np.flatnonzero(side == 1):
            hit = base[_may_link(k[base], n[base], k[p], n[p], threshold) & (comp_[base] != comp_[p])]
            keep[hit] = True
            keep[p] |= len(hit) > 0
        return t.select(columns.names).filter(pa.array(keep)).cast(columns)

    meets = c.staged(meets.groupBy("u", "kind", "i", "j").applyInArrow(sift, ", ".join(f"{x} long" for x in columns.names)), "meets")
    if meets.isEmpty():
        return None

    def join(key: tuple[pa.Scalar, ...], t: pa.Table) -> pa.Table:
        sides: tuple[list, list] = [], []
        for side, i, k, x in sorted(zip(*(t[f].to_pylist() for f in ("side", "doc_id", "c", "members")), strict=True)):
            sides[side].append((i, k, np.frombuffer(x, np.uint64)))
        found = _joints(*sides, key[1].as_py() == 0 and key[2].as_py() == 0, threshold)
        return pa.table({"u": pa.array([u for u, _ in found], pa.int64()), "v": pa.array([v for _, v in found], pa.int64())}, schema=_PAIR)

    return _sets_to(docs, meets, fields).groupBy("u", "kind", "i", "j").applyInArrow(join, "u long, v long")


def similar_documents(df: DataFrame, threshold: int = 80, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles (size of its set), component_id (least doc_id reachable by links) and class_id (least doc_id of
    an equal set).  Two documents link when 100 times their common members are at least `threshold` (80: the bands
    and signatures are made for it and above) times those of either.

    Null texts and texts without words have an empty set and link with nothing.  Rows that repeat a doc_id count as one
    document, that of the text that sorts first; rows with a null id are left out.  Other columns are ignored, an
    empty table gives an empty result."""
    if threshold < 80:
        raise ValueError("the bands hold for thresholds of 80 and more")
    docs = df.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text")).where("doc_id is not null")
    digest = pa.schema([("doc_id", pa.int64()), ("n", pa.int64()), ("d1", pa.int64()), ("d2", pa.int64()), ("sketch", pa.binary())])

    def digests(batches):
        for b in batches:
            for some in c.slices([b], "text"):
                e, first = shingle_sets(some.column(1))
                total = [np.concatenate([np.zeros(1, np.uint64), np.cumsum(c.mix(e ^ np.uint64(k)), dtype=np.uint64)]) for k in (0x5851F42D4C957F2D, 0x14057B7EF767814F)]
                yield pa.RecordBatch.from_arrays([some.column(0), pa.array(np.diff(first)), *(pa.array((t[first[1:]] - t[first[:-1]]).view(np.int64)) for t in total), pa.array([x.tobytes() for x in sketches(e, first)], pa.binary())], schema=digest)

    all_sets = c.staged(docs.mapInArrow(digests, "doc_id long, n long, d1 long, d2 long, sketch binary"), "sets")
    sets = all_sets.drop("sketch")
    classes = c.staged(sets.where("n > 0").groupBy("n", "d1", "d2").agg(F.min("doc_id").alias("class_id"), F.count("*").alias("k")), "classes")
    twins = sets.where("n > 0").join(classes.where("k > 1"), ["n", "d1", "d2"]).where("doc_id <> class_id").select("doc_id")
    reps = docs.join(_near(c.staged(twins, "twins")), "doc_id", "left_anti")
    buckets = c.n_tasks(docs, 8 << 20)
    groups = _send(reps, buckets).groupBy("bucket").applyInArrow(_meet, "u long, v long")
    star = c.staged(groups.distinct(), "star")
    nodes = star.select(F.explode(F.array("u", "v")).alias("doc_id")).distinct()
    known = c.staged(all_sets.join(_near(nodes), "doc_id", "left_semi").select(F.col("doc_id").alias("node"), "n", "sketch"), "sketches")
    links = c.staged(_links(reps, _likely(star, known, threshold), threshold), "links")
    comp = c.staged(c.components(links, "u", "v"), "components")
    # sets that share a signature have all met the least of them, but not one another: compare those that are in
    # different components
    more = _across(reps, star, comp, known, threshold)
    if more is not None:
        comp = c.staged(c.components(links.union(c.staged(more, "links")), "u", "v"), "components")
    of_class = classes.join(comp, F.col("class_id") == F.col("node"), "left").select("n", "d1", "d2", "class_id", F.coalesce("component", "class_id").alias("component_id"))
    # hot classes: a row for each document, joined on the class; AQE splits what is hot
    out = sets.join(of_class, ["n", "d1", "d2"], "left")
    return out.select("doc_id", F.col("n").alias("n_shingles"), F.coalesce("component_id", "doc_id").alias("component_id"), F.coalesce("class_id", "doc_id").alias("class_id"))
