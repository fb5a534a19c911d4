"""Language identification by interpolated Kneser-Ney character models, one for each language.

A word is scored on its own, between boundary marks, so a text's score is the sum of its words' scores and each
distinct word is scored once per process.  Texts are cut into pieces at white space and common marks; each distinct
piece is searched for words once per process.  The models of all languages share one sorted array of n-gram hashes with a
column of log-probabilities and one of back-off weights for each language: a binary search serves all languages.
The language of the lowest cross-entropy per letter wins; a text whose cross-entropy lies far above what its
language's own texts show is rejected.
"""

from __future__ import annotations

import re
import uuid
from collections import Counter, defaultdict
from functools import reduce
from itertools import chain, count, islice

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from rederive.llm import common as c

ORDER = 5
#: A text is rejected beyond this many standard deviations over the mean of its language.  The deviation of a text of n
#: letters is that of long texts times sqrt(1 + SPREAD / n), or what was measured on short ones if that is more.
REJECT_Z, SPREAD = 8.0, 300.0
_EDGE = "\x02"
_WORD = re.compile(r"[^\W\d_]+")
_TABLE = 500_000
#: Longer pieces are not remembered beyond their batch.
_LONG = 64


def words(text: str | None) -> list[str]:
    """Runs of letters in lower case.  Numbers that aren't decimal digits (fractions, superscripts) are no letters."""
    if not text:
        return []
    found = _WORD.findall(text.lower())
    if text.isascii() or all(map(str.isalpha, found)):
        return found
    return [x for w in found for x in ("".join(ch if ch.isalpha() else " " for ch in w).split() if not w.isalpha() else (w,))]


def pieces(text: str | None) -> list[str]:
    """The text in lower case, cut where no letter stands: the words of the pieces, in turn, are those of the text."""
    if not text:
        return []
    text = text.lower()
    for mark in ',.;:!?"()':
        text = text.replace(mark, " ")
    return text.split()


def _grams(counts: Counter, order: int) -> Counter:
    out: Counter = Counter()
    for w, n in counts.items():
        s = _EDGE * (order - 1) + w + _EDGE
        for i in range(len(w) + 1):
            out[s[i : i + order]] += n
    return out


def _distinct(x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where each distinct value of x stands, and for each of x the index of its value among those."""
    order = np.argsort(x)
    first = np.diff(x[order], prepend=x[order[:1]]) != 0
    first[:1] = True
    again = np.empty(len(x), np.int64)
    again[order] = np.cumsum(first) - 1
    return order[first], again


def _word_counts(counts: Counter) -> Counter:
    """Counts of words from those of pieces."""
    out: Counter = Counter()
    for x, n in counts.items():
        for w in (x,) if x.isalpha() else words(x):
            out[w] += n
    return out


def _gram_sums(counts: Counter, held: Counter, order: int) -> tuple[list[str], np.ndarray, np.ndarray]:
    """The n-grams of words, the sums of their counts and of their counts in held, whose words are all in counts."""
    names = list(counts)
    size = np.fromiter(map(len, names), np.int64, len(names)) + 1
    pad = _EDGE * (order - 1)
    flat = np.frombuffer("".join(pad + w + _EDGE for w in names).encode("utf-32-le"), np.uint32)
    there = np.zeros(int(flat.max(initial=0)) + 1, bool)
    there[flat] = True
    alphabet = np.flatnonzero(there).astype(np.uint32)
    base = len(alphabet)
    if base**order >= 1 << 63:  # a gram doesn't fit 64 bits
        own, kept = _grams(counts, order), _grams(held, order)
        return list(own), np.array(list(own.values()), np.int64), np.array([kept[g] for g in own], np.int64)
    code = (np.cumsum(there) - 1)[flat]
    start = np.arange(size.sum()) + np.repeat(np.arange(len(names)) * (order - 1), size)
    key = np.zeros(len(start), np.int64)
    for k in range(order):
        key = key * base + code[start + k]
    at, back = _distinct(key)
    grams = flat[start[at][:, None] + np.arange(order)].tobytes().decode("utf-32-le")
    sums = []
    for c_ in (counts, held):
        n = np.zeros(len(at), np.int64)
        np.add.at(n, back, np.repeat(np.fromiter((c_[w] for w in names), np.int64, len(names)), size))
        sums.append(n)
    return [grams[i : i + order] for i in range(0, len(grams), order)], *sums


def gram_counts(df: DataFrame, text: str, lang: str, order: int, held=None) -> DataFrame:
    """lang, gram, n and n_held over all texts, n_held over those for which held (a Column) is true: words are counted in
    each task and turned into n-grams before the shuffle."""
    schema = pa.schema([("lang", pa.string()), ("gram", pa.string()), ("n", pa.int64()), ("n_held", pa.int64())])

    def tally(batches):
        found: dict[tuple[str, bool], Counter] = {}

        def flush():
            for k in {k for k, _ in found}:
                kept, rest = (_word_counts(found.pop((k, x), Counter())) for x in (True, False))
                rest.update(kept)
                grams, n, n_held = _gram_sums(rest, kept, order)
                yield pa.RecordBatch.from_arrays([pa.array([k] * len(grams), pa.string()), pa.array(grams, pa.string()), pa.array(n), pa.array(n_held)], schema=schema)
            found.clear()

        for b in batches:
            for t, k, x in zip(*(b.column(i).to_pylist() for i in range(3)), strict=True):
                found.setdefault((k, x), Counter()).update(pieces(t))
            if sum(map(len, found.values())) > 200_000:
                yield from flush()
        yield from flush()

    rows = df.select(F.col(text).cast("string").alias("text"), F.col(lang).cast("string").alias("lang"), (F.lit(False) if held is None else held).alias("held"))
    rows = rows.where("text is not null and lang is not null")
    return rows.mapInArrow(tally, "lang string, gram string, n long, n_held long").groupBy("lang", "gram").agg(F.sum("n").alias("n"), F.sum("n_held").alias("n_held"))


def _hashes(codes: np.ndarray, order: int):
    """Hashes of the last 1, 2, ... `order` columns of a matrix of code points: each from the one before it."""
    h = np.zeros(len(codes), np.uint64)
    for k in range(codes.shape[1] - 1, codes.shape[1] - order - 1, -1):
        h = c.mix(h * np.uint64(0x9E3779B97F4A7C15) + codes[:, k] + np.uint64(1))
        yield h


def _hash(codes: np.ndarray) -> np.ndarray:
    *_, h = _hashes(codes, codes.shape[1])
    return h


def _kneser_ney(codes: np.ndarray, counts: np.ndarray, alphabet: int):
    """For orders 1 up: hashes of the grams in ascending order, their interpolated log-probabilities (not a number for
    contexts that are never predicted) and their log back-off weights as contexts; and the log-probability of a
    character never seen.  codes: the grams of the highest order, a row of code points each."""
    levels, t = [], counts.astype(float)
    h = _hash(codes)
    order = np.argsort(h)
    codes, t, h = codes[order], t[order], h[order]
    while True:
        levels.insert(0, (h, codes, t))
        if codes.shape[1] == 1:
            break
        # below the highest order a gram counts the different characters that stand before it
        h, at, n = np.unique(_hash(codes[:, 1:]), return_index=True, return_counts=True)
        codes, t = codes[at, 1:], n.astype(float)
    out, below = [], None
    for h, codes, t in levels:
        one, two = (t == 1).sum(), (t == 2).sum()
        d = one / (one + 2 * two) if one and two else 0.5
        context, back = np.unique(_hash(codes[:, :-1]) if codes.shape[1] > 1 else np.zeros(len(t), np.uint64), return_inverse=True)
        sums, kinds = np.bincount(back, t), np.bincount(back)
        weight = d * kinds / sums
        lower = 1.0 / alphabet if below is None else below[1][np.searchsorted(below[0], _hash(codes[:, 1:]))]
        p = (t - d) / sums[back] + weight[back] * lower
        if out:
            # contexts of edges alone are never predicted: they have a weight but no probability
            keys, logp, _ = out[-1]
            more = np.setdiff1d(context, keys)
            order = np.argsort(np.concatenate([keys, more]))
            keys, logp = np.concatenate([keys, more])[order], np.concatenate([logp, np.full(len(more), np.nan)])[order]
            backoff = np.zeros(len(keys))
            backoff[np.searchsorted(keys, context)] = np.log(weight)
            out[-1] = keys, logp, backoff
        else:
            root = float(np.log(weight[0] / alphabet))
        out.append((h, np.log(p), np.zeros(len(t))))
        below = h, p
    return out, root


def _find(keys: np.ndarray, h: np.ndarray) -> np.ndarray:
    """Where each of h stands in sorted keys; len(keys) says: not there."""
    at = np.searchsorted(keys, h)
    at[at == len(keys)] = 0
    at[keys[at] != h] = len(keys)
    return at


class LanguageModel:
    """Models of all languages in sorted hash arrays; plain arrays only, so it may be broadcast by its state."""

    def __init__(self, state: dict) -> None:
        self.__dict__.update(state)

    @property
    def state(self) -> dict:
        return dict(self.__dict__)

    @classmethod
    def fit(cls, df: DataFrame, text: str = "text", lang: str = "lang", order: int = ORDER) -> LanguageModel:
        """Learn from all rows of df whose text and language aren't null.  The distinct n-grams, all of them, come to the
        driver, one language after the other; the texts don't."""
        counts = c.staged(gram_counts(df, text, lang, order), "grams")
        out = cls.of_counts(counts, order)
        c.drop_staged(counts)
        return out

    @classmethod
    def of_counts(cls, counts: DataFrame, order: int = ORDER) -> LanguageModel:
        """The model of stored counts (lang, gram, n) of n-grams."""
        langs = sorted(r["lang"] for r in counts.select("lang").distinct().collect())
        state = {"order": order, "langs": langs, "mean": np.zeros(len(langs)), "sd": np.full(len(langs), np.inf), "short": np.zeros(len(langs))}
        if not langs:
            return cls(state)
        alphabet = counts.select(F.expr("right(gram, 1)")).distinct().count() + 1
        level: list[list] = [[] for _ in range(order)]
        roots = []
        for i, k in enumerate(langs):  # one language at a time on the driver, as arrays
            t = counts.where(F.col("lang") == k).select("gram", "n").toArrow()
            flat = np.frombuffer("".join(t["gram"].to_pylist()).encode("utf-32-le"), np.uint32)
            tables, root = _kneser_ney(flat.reshape(-1, order).astype(np.uint64), t["n"].to_numpy(), alphabet)
            roots.append(root)
            for own, (h, p, back) in zip(level, tables, strict=True):
                own.append((h, p.astype(np.float32), back.astype(np.float32), i))
        state |= {"root": np.array(roots), "keys": [], "logp": [], "back": []}
        for own in level:
            keys = np.unique(np.concatenate([h for h, *_ in own]))
            logp, back = np.full((len(keys) + 1, len(langs)), np.nan, np.float32), np.zeros((len(keys) + 1, len(langs)), np.float32)
            for h, p, b, i in own:
                at = np.searchsorted(keys, h)
                logp[at, i], back[at, i] = p, b
            state["keys"].append(keys)
            state["logp"].append(logp)
            state["back"].append(back)
        return cls(state)

    def score_words(self, new: list[str]) -> np.ndarray:
        """Log-probability of each word under each language."""
        size = np.fromiter(map(len, new), np.int64, len(new)) + 1
        first = np.concatenate([[0], np.cumsum(size)[:-1]])
        pad = _EDGE * (self.order - 1)
        flat = np.frombuffer("".join(pad + w + _EDGE for w in new).encode("utf-32-le"), np.uint32).astype(np.uint64)
        start = np.arange(size.sum()) + np.repeat(np.arange(len(new)) * (self.order - 1), size)
        # words share most of their n-grams: each distinct one is looked up once
        at, again = _distinct(_hash(np.lib.stride_tricks.sliding_window_view(flat, self.order))[start])
        codes = flat[start[at][:, None] + np.arange(self.order)]
        out = np.tile(self.root.astype(np.float32), (len(codes), 1))
        before = _hashes(codes[:, :-1], self.order - 1)
        back = None
        for keys, logp, weight, h in zip(self.keys, self.logp, self.back, _hashes(codes, self.order), strict=True):
            if back is not None:
                out += back
            p = logp[_find(keys, h)]
            np.copyto(out, p, where=~np.isnan(p))
            if (context := next(before, None)) is not None:
                back = weight[_find(keys, context)]
        return np.add.reduceat(out[again], first, axis=0)

    def cross_entropies(self, texts: list[str | None], table: dict) -> tuple[np.ndarray, np.ndarray]:
        """Nats per letter and word end of each text under each language, and each text's letters."""
        if "known" not in table or max(len(table["known"]), len(table["letters"])) > _TABLE:
            # a new piece gets the number of the next row
            table.update(known=defaultdict(count().__next__), rows=np.zeros((0, len(self.langs)), np.float32), letters=np.zeros(0, np.int64), words=np.zeros(0, np.int64))
        known, before = table["known"], len(table["known"])
        at = [np.fromiter(map(known.__getitem__, s), np.int64, len(s)) for s in map(pieces, texts)]
        if len(known) > before:
            self._learn(list(islice(reversed(known), len(known) - before))[::-1], table)
        rows, letters_of, words_of = table["rows"], table["letters"], table["words"]
        out, letters = np.zeros((len(texts), len(self.langs))), np.zeros(len(texts), np.int64)
        for i, k in enumerate(at):
            if n := int(letters_of[k].sum()):
                letters[i] = n
                out[i] = -rows[k].sum(0) / (n + words_of[k].sum())
        return out, letters

    def _learn(self, new: list[str], table: dict) -> None:
        """Rows of new pieces, in their order: a word's own, or the sum of those of a piece's words."""
        split = [(x,) if x.isalpha() else words(x) for x in new]
        n = np.fromiter(map(len, split), np.int64, len(split))
        flat = list(chain.from_iterable(split))
        rows = np.zeros((len(new), len(self.langs)), np.float32)
        if flat:
            scores = np.concatenate([self.score_words(flat[at : at + 20_000]) for at in range(0, len(flat), 20_000)])
            some, ends = n > 0, np.cumsum(n)
            rows[some] = np.add.reduceat(scores, (ends - n)[some], axis=0)
        table["rows"] = np.concatenate([table["rows"], rows])
        table["letters"] = np.concatenate([table["letters"], np.fromiter((sum(map(len, s)) for s in split), np.int64, len(split))])
        table["words"] = np.concatenate([table["words"], n])
        for x in new:
            if len(x) > _LONG:
                del table["known"][x]


_PRED = [("lang_pred", pa.string()), ("score", pa.float64()), ("cross_entropy", pa.float64()), ("rejected", pa.bool_())]
PRED_SQL = "lang_pred string, score double, cross_entropy double, rejected boolean"


def judge(model: LanguageModel, texts: list[str | None], table: dict) -> list[pa.Array]:
    n = len(texts)
    if not model.langs:
        return [pa.array(["und"] * n), pa.array([0.0] * n), pa.array([None] * n, pa.float64()), pa.array([True] * n)]
    h, letters = model.cross_entropies(texts, table)
    best = h.argmin(1)
    low = h[np.arange(n), best]
    score = 1 / np.exp(np.minimum(4 * (low[:, None] - h), 0)).sum(1)
    some = letters > 0
    # short texts stray further: the margin widens as letters get fewer
    far = low > model.mean[best] + REJECT_Z * np.sqrt(model.sd[best] ** 2 + model.short[best] / np.maximum(letters, 1))
    return [pa.array(np.where(some, np.array(model.langs, object)[best], "und"), pa.string()), pa.array(np.where(some, score, 0.0)), pa.array(low, mask=~some), pa.array(far | ~some)]


def predict(df: DataFrame, model: LanguageModel, text: str = "text", reject: bool | None = None) -> DataFrame:
    """df with lang_pred, score (0 to 1), cross_entropy and rejected behind its columns; with reject, df's own columns
    and only the rows that aren't rejected.  A text that is null or has no letter is `und`, of score 0, and
    rejected.  A model without languages finds every text `und`.  Columns of df with the new names are an error."""
    state, column = df.sparkSession.sparkContext.broadcast(model.state), text
    key = uuid.uuid4().hex
    own = None if reject else pa.schema(_PRED)
    if own is not None and (clash := set(own.names) & set(df.columns)):
        raise ValueError(f"columns named {sorted(clash)} are there already")

    def run(batches):
        model = LanguageModel(state.value)
        for b in batches:
            for some in c.slices([b], column, 1_000_000, keep=key):
                new = judge(model, some.column(column).to_pylist(), c.big_cache(key))
                if reject:
                    yield some.filter(pa.compute.invert(new[3]))
                else:
                    yield pa.RecordBatch.from_arrays([*some.columns, *new], names=[*some.schema.names, *own.names])

    schema = T.StructType([*df.schema.fields, *([] if reject else T.StructType.fromDDL(PRED_SQL).fields)])
    return df.mapInArrow(run, schema)


def _own_entropies(rows: DataFrame, model: LanguageModel) -> DataFrame:
    """lang, cross_entropy and x (one over the letters) of the rows (text, lang) whose language the model finds."""
    state, key = rows.sparkSession.sparkContext.broadcast(model.state), uuid.uuid4().hex
    out = pa.schema([("lang", pa.string()), ("cross_entropy", pa.float64()), ("x", pa.float64())])

    def run(batches):
        model = LanguageModel(state.value)
        for b in batches:
            for some in c.slices([b], "text", 1_000_000, keep=key):
                h, letters = model.cross_entropies(some.column("text").to_pylist(), c.big_cache(key))
                low, lang = h.min(1), np.array(some.column("lang").to_pylist(), object)
                found = (np.array(model.langs, object)[h.argmin(1)] == lang) & (letters > 0)
                yield pa.RecordBatch.from_arrays([pa.array(lang[found], pa.string()), pa.array(low[found]), pa.array(1 / letters[found])], schema=out)

    return rows.select("text", "lang").mapInArrow(run, "lang string, cross_entropy double, x double")


def fit_calibrated(df: DataFrame, text: str = "text", lang: str = "lang") -> LanguageModel:
    """Fit on all labelled rows of df.  The rejection is calibrated on all of them too, each judged by a model that hasn't
    seen it: rows are halved by the hash of their texts, so copies stay together, and each half is judged by a model of
    the other.  A language without rows that such a model recognises is calibrated by the model of all rows; one that
    was never recognised rejects nothing."""
    rows = df.select(F.col(text).cast("string").alias("text"), F.col(lang).cast("string").alias("lang")).where("text is not null and lang is not null")
    held = F.pmod(F.xxhash64("text"), F.lit(2)) == 0
    counts = c.staged(gram_counts(rows, "text", "lang", ORDER, held), "grams")  # all three models come from one scan
    model = LanguageModel.of_counts(counts)
    if not model.langs:
        c.drop_staged(counts)
        return model

    def calibrate(got: DataFrame) -> None:
        long = got.groupBy("lang").agg(F.mean(F.when(F.col("x") <= 0.025, F.col("cross_entropy"))).alias("m"), F.stddev_pop(F.when(F.col("x") <= 0.025, F.col("cross_entropy"))).alias("s"), F.mean("cross_entropy").alias("any"))
        long = long.select("lang", F.coalesce("m", "any").alias("m"), F.coalesce("s", F.lit(0.0)).alias("s"))
        # how the square of the deviation grows as texts get shorter
        grows = got.join(F.broadcast(long), "lang").withColumn("d", F.col("cross_entropy") - F.col("m")).groupBy("lang", "m", "s").agg(F.coalesce(F.regr_slope(F.col("d") * F.col("d"), "x"), F.lit(0.0)).alias("k"))
        for r in grows.collect():
            i = model.langs.index(r["lang"])
            sd = max(r["s"], 0.03)
            model.mean[i], model.sd[i], model.short[i] = r["m"], sd, max(SPREAD * sd * sd, r["k"])

    parts = []
    for n, part in ((F.col("n") - F.col("n_held"), held), (F.col("n_held"), ~held)):
        half = LanguageModel.of_counts(counts.select("lang", "gram", n.alias("n")).where("n > 0"))
        if half.langs:
            parts.append(c.staged(_own_entropies(rows.where(part), half), "entropies"))
    c.drop_staged(counts)
    if parts:
        calibrate(reduce(DataFrame.union, parts))
    if missing := [k for i, k in enumerate(model.langs) if np.isinf(model.sd[i])]:
        parts.append(c.staged(_own_entropies(rows.where(F.col("lang").isin(missing)), model), "entropies"))
        calibrate(parts[-1])
    for part in parts:
        c.drop_staged(part)
    return model
