"""Small fixtures with nulls, empty and long texts, ties, repeats and clashing columns, against brute force."""

import hashlib
import random
import re
import zlib
from collections import defaultdict

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from rederive.llm import common, decontaminate, html_extract, language_id, line_dedup, ngram_join, packing, quality, substring_dedup, token_store, tokens, vector_join
from rederive.llm.queries import tokenizer_path

DOC = "doc_id long, text string, lang string, source string, n_chars long"


def frame(spark, rows, schema="doc_id long, text string"):
    return spark.createDataFrame(rows, schema)


def sample_texts(seed=3, n=120):
    rng = random.Random(seed)
    words = [f"w{i}" for i in range(400)]
    base = [" ".join(rng.choice(words) for _ in range(rng.randint(0, 90))) for _ in range(n)]
    out = []
    for t in base:
        out.append(t)
        w = t.split()
        if len(w) > 30 and rng.random() < 0.5:
            out.append(t if rng.random() < 0.3 else " ".join(w[: rng.randint(20, len(w))] + ["x"]))
        if len(w) > 30 and rng.random() < 0.5:
            w[rng.randrange(len(w))] = "y"
            out.append(" ".join(w))
    out += ["", None, "   ", "a a a a a a a a a a a a a a a a a a a a a a a a", "b " * 50, "a " * 60, "one", "One", "one two three four", "one two three four five", " ".join(words * 3)]
    rng.shuffle(out)
    return list(enumerate(out))


def test_word_hashes_agree_between_paths(monkeypatch):
    texts = pa.array(["Ab c\tD", None, "", "x" * 5000 + " é ", "a" * 300])
    h, s, e, first, data = common.doc_words(texts)
    monkeypatch.setattr(common, "_PREFIX", 16)
    common.process_cache().pop("powers", None)
    h2 = common.doc_words(texts)[0]
    common.process_cache().pop("powers", None)
    assert (h == h2).all() and first.tolist() == [0, 3, 3, 3, 5, 6]
    assert len(set(h.tolist())) == 6


def test_components(spark):
    rng = random.Random(1)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(i, i + 1) for i in range(1000, 1040)] + [(5, 5)]
    got = {r["node"]: r["component"] for r in common.components(frame(spark, edges, "a long, b long")).collect()}
    up = {}

    def find(x):
        while up.setdefault(x, x) != x:
            x = up[x]
        return x

    for a, b in edges:
        a, b = find(a), find(b)
        up[max(a, b)] = min(a, b)
    assert all(got.get(x, x) == find(x) for x in up)
    assert common.components(frame(spark, [], "a long, b long")).count() == 0


def test_substring_dedup(spark):
    docs = sample_texts()
    seen, want = set(), {}
    for i, t in docs:
        w = re.findall(r"[^\x20\x09-\x0D]+", t or "")
        gone = [False] * len(w)
        for p in range(len(w) - 19):
            k = tuple(w[p : p + 20])
            if k in seen:
                gone[p : p + 20] = [True] * 20
            seen.add(k)
        want[i] = len(w), sum(gone), " ".join(x for x, g in zip(w, gone) if not g)
    df = frame(spark, docs).repartition(5).withColumn("batch", F.lit(1)).withColumn("n_words", F.lit("clash"))
    got = {r["doc_id"]: (r["n_words"], r["n_removed"], r["text"]) for r in substring_dedup.substring_dedup(df).collect()}
    assert got == want and any(x[1] for x in want.values())
    assert substring_dedup.substring_dedup(frame(spark, [])).count() == 0
    twice = frame(spark, [(1, "a b"), (1, "a b"), (None, "z"), (2, None)])
    assert sorted((r["doc_id"], r["n_words"]) for r in substring_dedup.substring_dedup(twice).collect()) == [(1, 2), (2, 0)]


def test_recompression_is_locally_consistent():
    rng = np.random.default_rng(2)
    core = rng.integers(1, 50, 60).astype(np.uint64)
    found = []
    for pad in (0, 7, 23):
        h = common.mix(np.concatenate([rng.integers(50, 99, pad).astype(np.uint64), core, rng.integers(50, 99, 11).astype(np.uint64)]))
        name, left, right, slot0 = substring_dedup.recompress(h, np.array([0, len(h)]))
        inside = (left >= slot0[0] + pad) & (right <= slot0[0] + pad + 60)
        found.append({(int(n), int(a) - pad) for n, a in zip(name[inside], left[inside])})
    assert found[0] and found[0] == found[1] == found[2]


def brute_components(docs):
    low = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))
    sets = {}
    for i, t in docs:
        w = (t or "").encode().translate(low).split()
        sets[i] = {tuple(w[k : k + 5]) for k in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} - {()}
    up = {i: i for i in sets}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in sets.items():
        for j, b in sets.items():
            if i < j and a and b and 100 * len(a & b) >= 80 * len(a | b):
                p, q = find(i), find(j)
                up[max(p, q)] = min(p, q)
    return {i: (len(s), find(i)) for i, s in sets.items()}


def test_ngram_join(spark):
    docs = sample_texts(5)
    rng = random.Random(9)
    base = [f"q{i}" for i in range(60)]
    for k in range(30):  # a family with chains
        w = list(base)
        for _ in range(rng.randint(0, 2)):
            w[rng.randrange(60)] = f"z{rng.randrange(9)}"
        docs.append((1000 + k, " ".join(w)))
    docs += [(2000 + n, " ".join(f"s{i}" for i in range(n))) for n in range(4, 30)]  # each differs from the next by one shingle
    df = frame(spark, docs).repartition(4).withColumn("u", F.lit(0))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.similar_documents(df).collect()}
    assert got == brute_components(docs)
    assert ngram_join.similar_documents(frame(spark, [])).count() == 0


def test_ngram_join_compares_an_outsider_with_a_whole_component(spark):
    """Copies of one edited word with smaller ids than the original hide it from a copy of two edits that only it is near."""
    rng, docs = random.Random(11), []
    for f in range(40):
        base = [f"f{f}w{i}" for i in range(100)]
        places = rng.sample(range(10, 90, 8), 8)
        for k, edits in enumerate([*([p] for p in places[:6]), [], places[6:]]):
            docs.append((100 * f + k, " ".join("new" + x if i in edits else x for i, x in enumerate(base))))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in ngram_join.similar_documents(frame(spark, docs).repartition(4)).collect()}
    assert got == brute_components(docs)


def test_signatures_cover_all_pairs_at_the_threshold():
    rng = np.random.default_rng(4)
    for n in [5, 6, 7, 9, 12, 18, 25, 40, 70, 150, 400, 1500]:
        for _ in range(12):
            a = np.unique(rng.integers(1, 1 << 62, n).astype(np.uint64))
            most = (2 * len(a)) // 9
            drop = rng.integers(0, most + 1)
            b = np.unique(np.concatenate([a[rng.permutation(len(a))[drop:]], rng.integers(1, 1 << 62, rng.integers(0, most - drop + 1)).astype(np.uint64)]))
            both = len(np.intersect1d(a, b))
            if 100 * both >= 80 * (len(a) + len(b) - both):
                x, own = ngram_join.signatures(np.concatenate([a, b]), np.array([0, len(a), len(a) + len(b)]))
                assert (np.array_equal(a, b)) or set(x[own == 0].tolist()) & set(x[own == 1].tolist()), (n, len(a), len(b), both)


def test_line_dedup(spark):
    rng = random.Random(2)
    lines = [f"line {i}" for i in range(12)] + ["", " ", "x"]
    docs = [(i, "\n".join(rng.choice(lines) for _ in range(rng.randint(1, 14)))) for i in range(60)] + [(90, None), (91, ""), (92, "a\na\na\na\na"), (93, "\n\n")]
    seen, want = set(), {}
    for i, t in docs:
        ls = (t or "").split("\n")
        at = [k for k, x in enumerate(ls) if x.strip(" ")]
        gone = set()
        for p in range(len(at) - 2):
            k = tuple(ls[x] for x in at[p : p + 3])
            if k in seen:
                gone |= set(at[p : p + 3])
            seen.add(k)
        want[i] = (t if not gone else "\n".join(x for k, x in enumerate(ls) if k not in gone), len(at), len(gone))
    df = frame(spark, docs).repartition(3).withColumn("_d2", F.lit(1)).withColumn("_i", F.lit("clash"))
    out = line_dedup.line_dedup(df)
    got = {r["doc_id"]: (r["text"], r["n_lines"], r["n_removed"]) for r in out.collect()}
    assert got == want and any(x[2] for x in want.values())
    assert line_dedup.line_dedup(frame(spark, [])).count() == 0


def test_line_dedup_counts_words_too(spark):
    import corpus_pipeline

    rng = random.Random(6)
    lines = [" ".join(f"v{k}x{i}" for i in range(n)) for k, n in enumerate((1, 3, 20, 24, 26, 30, 49, 50, 70))] + ["", " ", "\t", "  a\t b  "]
    docs = [(i, "\n".join(rng.choice(lines) if rng.random() < 0.5 else f"own {i} {j}" for j in range(rng.randint(1, 8)))) for i in range(80)] + [(90, None), (91, ""), (92, lines[8] + "\n" + lines[8])]
    seen, want = set(), {}
    for i, t in docs:
        ls = (t or "").split("\n")
        at = [k for k, x in enumerate(ls) if x.strip(" ")]
        gone = set()
        for p in range(len(at)):
            for n in (1, 2, 3):
                k = tuple(ls[x] for x in at[p : p + n])
                if len(k) == n and (n == 3 or sum(len(x.split()) for x in k) >= 50):
                    gone |= set(at[p : p + n]) if k in seen else set()
                    seen.add(k)
        want[i] = (t if not gone else "\n".join(x for k, x in enumerate(ls) if k not in gone), len(at), len(gone))
    got = {r["doc_id"]: (r["text"], r["n_lines"], r["n_removed"]) for r in line_dedup.line_dedup(frame(spark, docs).repartition(3), words=50).collect()}
    assert got == want and any(x[2] in (1, 2) for x in want.values())
    # the pipeline's stage takes a repeated long line for a match
    out = corpus_pipeline.lines(spark, frame(spark, [(1, "first\n" + lines[8]), (2, "second\n" + lines[8])]), "")
    assert {r["doc_id"]: r["text"] for r in out.collect()} == {1: "first\n" + lines[8], 2: "second"}


def test_pipeline_lines_filter_finished_texts(spark):
    import corpus_pipeline

    long = " ".join(f"w{i}" for i in range(60))
    df = frame(spark, [(1, long, 3), (2, long, 3), (3, f"{long}\nown words", 3), (4, "", 0), (5, None, None)], "doc_id long, text string, n_chars long")
    out = corpus_pipeline.lines(spark, df, "")
    got = {r["doc_id"]: (r["text"], r["n_chars"]) for r in out.collect()}
    assert got == {1: (long, 3), 3: ("own words", 9), 4: ("", 0), 5: (None, None)}
    splits = [x._jdf.queryExecution().optimizedPlan().toString().count("split(") for x in (out, line_dedup.line_dedup(df, words=line_dedup.T_WORDS))]
    assert splits[0] == splits[1]


def test_line_dedup_lets_other_columns_have_any_names(spark):
    names = ["_id", "_starts", "_counted", "_gone", "_lines", "_d", "_t", "_row", "_h", "a.b"]
    docs = [(1, "a\nb\nc\nd"), (2, "x\na\nb\nc"), (3, None), (4, "")]
    df = frame(spark, docs).select("*", *(F.concat(F.lit(x), F.col("doc_id").cast("string")).alias(x) for x in names))
    rows = {r["doc_id"]: r for r in line_dedup.line_dedup(df).collect()}
    assert all(rows[i][x] == f"{x}{i}" for i in range(1, 5) for x in names)
    assert [rows[i]["text"] for i in range(1, 5)] == ["a\nb\nc\nd", "x", None, ""]
    with pytest.raises(ValueError):
        line_dedup.line_dedup(df.withColumn("n_lines", F.lit(1)))


def test_decontamination_compares_words_behind_the_seeds(spark, monkeypatch):
    monkeypatch.setattr(common, "mix", lambda x: x & np.uint64(0xFF))  # rolling hashes that nearly all collide
    index = decontaminate._Index([1], ["one two three four five six seven eight nine ten"], 5)
    index.words, own = np.arange(10, dtype=np.uint64) + np.uint64(1000), decontaminate.plain_words
    monkeypatch.setattr(decontaminate, "plain_words", lambda t: (np.arange(10, dtype=np.uint64) + np.uint64(2000), np.array([0, 10])))
    index.seed, index.item, index.pos = common.rolling(np.arange(10, dtype=np.uint64) + np.uint64(2000), 5), np.zeros(6, int), np.arange(6)
    index.sieve[:] = True
    assert index.leaks(None, 0.5) == [] and own is not None


def test_a_form_around_a_page_keeps_its_article(spark):
    trees = html_extract.train()
    prose = "".join(f"<p>This is paragraph {i} of a long story, and it goes on for a good while, with words and more words.</p>" for i in range(6))
    page = f'<html><body><form id="aspnetForm" action="/p"><nav><ul><li><a href="/a">Home</a></li><li><a href="/b">More</a></li></ul></nav><article><h1>A story</h1>{prose}</article><footer><p>Copyright 2020.</p></footer></form></body></html>'
    text = html_extract.extract(trees, [page])[0]
    assert "paragraph 0" in text and "paragraph 5" in text and "Home" not in text and "Copyright" not in text


def test_words_are_letters_alone():
    assert language_id.words("½ ② ² 12 x² a½b _ Ünï ᾳ") == ["x", "a", "b", "ünï", "ᾳ"]


def test_greedy_tiles():
    pairs = np.array([(i, i + 10) for i in range(4)] + [(i, i) for i in range(20, 26)])
    assert decontaminate.tiles(pairs, 5) == [(20, 20, 10), (0, 10, 8)]
    # two matches compete for the same item words: the longer wins, the rest of the other is too short
    pairs = np.array([(i, i) for i in range(6)] + [(i, i + 100) for i in range(4, 8)])
    assert decontaminate.tiles(pairs, 5)[0] == (0, 0, 10)


def test_decontamination(spark):
    item = " ".join(f"b{i}" for i in range(24))
    half = item.split()
    docs = [(1, "Intro " + item.upper() + " end"), (2, " ".join(half[12:]) + " middle " + " ".join(half[:12])), (3, " ".join(half[:6])), (4, None), (5, ""), (6, "b1, b2; b3. b4! b5 b6 b7 b8 b9 b10 b11 b12 b13 b14"), (6, item)]
    bench = frame(spark, [(7, item), (8, "too short"), (9, None), (10, "other words that nobody in the documents has ever used before")], "item_id long, text string")
    got = sorted((r["doc_id"], r["item_id"], r["covered"]) for r in decontaminate.leaks(frame(spark, docs), bench).collect())
    assert got == [(1, 7, 24), (2, 7, 24), (6, 7, 14), (6, 7, 24)]
    left = decontaminate.without_leaks(frame(spark, docs).withColumn("item_id", F.lit(0)), bench)
    assert sorted(r["doc_id"] for r in left.collect()) == [3, 4, 5] and left.columns == ["doc_id", "text", "item_id"]
    assert decontaminate.leaks(frame(spark, docs), bench.where("false")).count() == 0
    assert decontaminate.leaks(frame(spark, []), bench).count() == 0


def test_decontamination_in_passes(spark, monkeypatch):
    monkeypatch.setattr(decontaminate, "PASS_BYTES", 40)
    items = [(i, " ".join(f"t{i}x{j}" for j in range(10))) for i in range(6)]
    docs = [(i, "pre " + t + " post") for i, t in items]
    got = sorted((r["doc_id"], r["item_id"]) for r in decontaminate.leaks(frame(spark, docs), frame(spark, items, "item_id long, text string")).collect())
    assert got == [(i, i) for i in range(6)]


def test_tokens_equal_whole_texts():
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer_path())
    rng = random.Random(1)
    alphabet = [" ", " ", "\n", "\t", "a", "B", "é", "1", "’", "'", "s", ".", ",", "<|endoftext|>", "中", "🙂", "\r\n", "don't", " ", "word", "Über", "ſ", "ª"]
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 25))) for _ in range(3000)] + [None, "", " ", "  a", "a  b", "x" * 5000]
    got = tokens.encoder(tokenizer_path(), 0)(texts)
    want = [np.array([*t.encode(x or "", add_special_tokens=False).ids, 0], "<u4").tobytes() for x in texts]
    assert got == want


def test_lines_of_tokens_are_remembered_alone(monkeypatch):
    """Lines meet in ever new pairs: a part that holds line feeds is made of its lines, and its ids are those of the whole text."""
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer_path())
    rng = random.Random(6)
    alphabet = [" ", " ", " ", "\n", "\n", "\n\n", "\r\n", "\t", "a", "Bé", "the", "'s", "'", ".", ",", "12", "_", "ɏ", "ɐ", "ª", "中", "\xa0", "\x1c", "\x85"]
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 25))) for _ in range(3000)] + ["a \nfoo b\nfoo", "b\nfoo a \nfoo", "x y\nz\n", "\nx y", "a b\n'll c"]
    pairs = [f"one {x}.\n{y} two" for x in ("ab", "cd", "ef", "gé", "hi", "jk") for y in ("Lm", "No", "Pq", "Rs", "Té", "Uv")]
    monkeypatch.setattr(tokens, "big_cache", lambda owner, kept={}: kept)
    got = tokens.encoder(tokenizer_path(), 0)(pairs)
    parts = next(iter(tokens.big_cache("").values()))[0]
    assert len(parts) == 14 and len(parts.lines) == 6  # six words with and without their mark, "two" and the first word
    for some, ids in ((pairs, got), (texts, tokens.encoder(tokenizer_path(), 0)(texts))):
        assert ids == [np.array([*t.encode(x, add_special_tokens=False).ids, 0], "<u4").tobytes() for x in some]
    monkeypatch.setattr(tokens, "TABLE", 5)
    assert tokens.encoder(tokenizer_path(), 0)(pairs) == got


def test_distinct_parts_are_looked_up_once_a_call(monkeypatch):
    """Every part of every text was looked up in the table, which took a third of the encoding."""
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer_path())
    asked = []
    monkeypatch.setattr(tokens, "big_cache", lambda owner, kept={}: kept)
    monkeypatch.setattr(tokens._Parts, "get", lambda self, x, *a: asked.append(x) or dict.get(self, x, *a), raising=False)
    monkeypatch.setattr(tokens._Parts, "__getitem__", lambda self, x: asked.append(x) or (dict.get(self, x) or self.__missing__(x)), raising=False)
    texts = [f"one {'two three. ' * 50}four.\nFive" for _ in range(20)]
    odd = ["x  y", "x y\n", "x \ny z", "x y\n\nz w", "x y\r\nz", "x \n", "x y\nz  w\nv", " x", "x", "x ", "\nx y", "x\ny z\nw", "x y \nz w\nv u", None, ""]
    for some in (texts, [*odd, *texts, *odd], odd):
        want = [np.array([*t.encode(x or "", add_special_tokens=False).ids, 0], "<u4").tobytes() for x in some]
        assert tokens.encoder(tokenizer_path(), 0)(some) == want
        assert tokens.encoder(tokenizer_path(), 0, thrifty=True)(some) == want
    asked.clear()
    tokens.encoder(tokenizer_path(), 0)(texts)
    assert 0 < len(asked) <= 20 + 10  # each text's first part, then distinct parts


def test_thrifty_tables_hold_only_parts_that_come_again(monkeypatch):
    """The pipeline's last stage took too much memory: most of a worker's table were words that stand once in its texts."""
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(tokenizer_path())
    rng = random.Random(8)
    once = ["".join(rng.choice("abcdefghié") for _ in range(12)) for _ in range(20_000)]
    texts = [f"the {' often '.join(once[k : k + 20])} and.\nThen ab" for k in range(0, len(once), 20)]
    want = [np.array([*t.encode(x, add_special_tokens=False).ids, 0], "<u4").tobytes() for x in texts]
    monkeypatch.setattr(tokens, "big_cache", lambda owner, kept={}: kept)
    assert tokens.encoder(tokenizer_path(), 0, thrifty=True)(texts) == want
    parts = next(iter(tokens.big_cache("").values()))[0]
    assert {"often", "and.", "ab", "and"} <= set(parts) and len(parts) + len(parts.lines) < 500  # the rest by chance of their marks
    assert tokens.encoder(tokenizer_path(), 0, thrifty=True)(texts) == want
    assert len(parts) > 20_000
    monkeypatch.setattr(tokens, "THRIFTY_TABLE", 5)
    monkeypatch.setattr(tokens, "MARKS", 4)
    parts.seen = parts.lines.seen = None
    thrifty = tokens.encoder(tokenizer_path(), 0, thrifty=True)
    assert [thrifty([x])[0] for x in texts] == want and len(parts) < 100
    assert tokens.encoder(tokenizer_path(), 0)(texts) == want and parts.seen is None and len(parts) > 20_000


def test_pipeline_packs_thriftily(spark, monkeypatch):
    import corpus_pipeline

    asked = {}
    monkeypatch.setattr(corpus_pipeline, "pack_documents", lambda docs, path, **kw: asked.update(kw) or packing.pack_documents(docs, path, **kw))
    docs = frame(spark, sample_texts(9)).repartition(2, "doc_id").cache()
    got = corpus_pipeline.packing(spark, docs, "")
    assert asked == {"thrifty": True}
    assert sorted(got.collect()) == sorted(packing.pack_documents(docs, tokenizer_path()).collect())


def test_token_store(spark, tmp_path):
    docs = [(3, "hello world"), (1, None), (2, ""), (9, "a b c " * 400), (5, "x"), (5, "x"), (-4, "ünï")]
    store = token_store.TokenStore.write(frame(spark, docs).withColumn("part", F.lit(1)), str(tmp_path / "s"), tokenizer_path(), bytes_each=20)
    encode = tokens.encoder(tokenizer_path(), 0)
    at, want = 0, []
    for i, t in sorted(docs, key=lambda x: (x[0], x[1] or "")):
        ids = encode([t])[0]
        want.append((i, at, len(ids) // 4, zlib.crc32(ids)))
        at += len(ids) // 4
    assert sorted(map(tuple, store.checksums().collect())) == sorted(want)
    one = store.tokens([9]).collect()
    assert len(one) == 1 and np.array(one[0]["tokens"], "<u4").tobytes() == encode(["a b c " * 400])[0]
    plan = store.metadata()._jdf.queryExecution().executedPlan().toString()
    assert "ReadSchema" in plan and "array<int>" not in plan
    assert token_store.TokenStore.write(frame(spark, []), str(tmp_path / "e"), tokenizer_path()).checksums().count() == 0


def test_packing(spark):
    docs = sample_texts(7) + [(500, "word " * 3000), (501, None)]
    rows = packing.pack_documents(frame(spark, docs).repartition(3), tokenizer_path(), length=64, max_segments=4).collect()
    encode = tokens.encoder(tokenizer_path(), 0)
    ids = {i: encode([t])[0] for i, t in docs}
    pieces, bins = defaultdict(list), defaultdict(list)
    for r in rows:
        pieces[r["doc_id"]].append((r["start"], r["length"]))
        bins[r["sequence_id"]].append((r["offset"], r["length"]))
        assert r["ids_crc32"] == zlib.crc32(ids[r["doc_id"]][4 * r["start"] : 4 * (r["start"] + r["length"])])
    assert set(pieces) == set(ids)
    for i, p in pieces.items():
        at = 0
        for s, n in sorted(p):
            assert s == at and n > 0
            at += n
        assert at * 4 == len(ids[i])
    for b in bins.values():
        at = 0
        for o, n in sorted(b):
            assert o == at
            at += n
        assert at <= 64 and len(b) <= 4
    assert packing.pack_documents(frame(spark, []), tokenizer_path()).count() == 0


def test_vector_packing_limits():
    rng = np.random.default_rng(3)
    d = np.stack([rng.integers(1, 400, 500), rng.integers(1, 6, 500), rng.integers(0, 300, 500)], 1)
    d[:, 2] = np.minimum(d[:, 2], d[:, 0])
    p = packing.Packer((1000, 8, 600), False)
    bins = p.add(list(range(500)), d) + p.close()
    got = [[x[0] for x in b] for _, b in bins]
    assert sorted(i for b in got for i in b) == list(range(500))
    assert all((d[b].sum(0) <= [1000, 8, 600]).all() for b in got)
    least = max(np.ceil(d.sum(0) / [1000, 8, 600]))
    assert len(got) <= 1.15 * least + 1
    with pytest.raises(ValueError):
        packing.Packer((10, 1, 10), False).add([1], np.array([[11, 1, 0]]))


def test_conversations(spark, sf):
    d = packing.conversation_demands(spark.read.parquet(f"{sf}/conversations.parquet"), tokenizer_path())
    rows = {r["conv_id"]: r for r in d.collect()}
    limits = (max(r["n_tokens"] for r in rows.values()) + 500, 40, max(r["n_loss"] for r in rows.values()) + 200)
    bins = defaultdict(list)
    for r in packing.pack_examples(d, "conv_id", limits).collect():
        bins[r["bin_id"]].append(rows[r["id"]])
    assert sum(map(len, bins.values())) == len(rows)
    for b in bins.values():
        assert all(sum(r[k] for r in b) <= x for k, x in zip(("n_tokens", "n_segments", "n_loss"), limits))


def vectors(seed=1):
    rng = np.random.default_rng(seed)
    v = rng.normal(size=(300, 16))
    v[40:80] = v[0] + rng.normal(size=(40, 16)) * 0.12
    v[80:90] = v[80]
    rows = [(i, [float(y) for y in np.float32(x)]) for i, x in enumerate(v)]
    return rows + [(900, None), (901, []), (902, [0.0] * 16), (903, [float("nan")] * 16), (904, [None] * 16), (905, [1.0, 2.0]), (906, [2.0, 4.0]), (907, [float("inf")] * 16)]


@pytest.mark.parametrize("kind", ["float", "double"])
def test_vector_join(spark, kind):
    rows = vectors()
    df = frame(spark, rows, f"vec_id long, embedding array<{kind}>").withColumn("rep", F.lit(3)).repartition(3)
    got = {r["vec_id"]: (r["n_links"], r["component_id"], r["kept"]) for r in vector_join.cosine_links(df, block=16).collect()}
    ok = {i: np.array(v, float) for i, v in rows if v and None not in v and np.isfinite(v).all() and any(v)}
    up, n = {i: i for i, _ in rows}, defaultdict(int)

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for i, a in ok.items():
        for j, b in ok.items():
            if i < j and len(a) == len(b) and a @ b / np.sqrt((a @ a) * (b @ b)) >= 0.95:
                n[i] += 1
                n[j] += 1
                p, q = find(i), find(j)
                up[max(p, q)] = min(p, q)
    assert got == {i: (n[i], find(i), find(i) == i) for i, _ in rows}
    assert vector_join.cosine_links(df.where("false")).count() == 0


def shuffled(spark):
    stages = spark.sparkContext._jsc.sc().statusStore().stageList(None, False, False, spark.sparkContext._gateway.new_array(spark._jvm.double, 0), None)
    return sum(stages.apply(i).shuffleWriteBytes() for i in range(stages.size()))


def test_vector_join_deals_no_vectors_to_pairs_of_tiles(spark, monkeypatch):
    """Directions without any order: every pair of tiles meets, and one group of near copies spans many tiles."""
    monkeypatch.setattr(vector_join, "TILE_BYTES", 16 * 32 * 8, raising=False)
    rng = np.random.default_rng(5)
    v = rng.normal(size=(6000, 32)).astype(np.float32)
    v[::5] = v[0] + rng.normal(size=(1200, 32)) * 0.03
    df = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(v)], "vec_id long, embedding array<float>").repartition(4).persist()
    assert df.count() == 6000
    before = shuffled(spark)
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in vector_join.cosine_links(df, block=16).collect()}
    assert got == {i: (1199, 0) if i % 5 == 0 else (0, i) for i in range(6000)}
    assert shuffled(spark) - before < 5 * v.nbytes
    df.unpersist()


def test_links_fold_to_a_row_each():
    rep, low = np.array([7, 9, 9, 4, 30, 8]), np.array([5, 7, 9, 4, 8, 8])
    got = vector_join._fold(rep, low, np.array([1, 2, 3, 4, 5, 6]))
    assert [x.tolist() for x in got] == [[4, 7, 8, 9, 30], [4, 5, 8, 5, 8], [4, 1, 6, 5, 5]]


def test_language_id(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = language_id.fit_calibrated(docs.where("doc_id % 5 <> 0"))
    got = language_id.predict(docs.where("doc_id % 5 = 0"), model)
    share = got.agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("int"))).first()[0]
    assert share > 0.97 and got.where("rejected").count() == 0
    odd = [(1, None), (2, ""), (3, "123 !! ½ ② ²"), (4, "the of and"), (5, "the of and"), (6, "zqxj " * 30)]
    rows = {r["doc_id"]: r for r in language_id.predict(frame(spark, odd).withColumn("lang", F.lit("zz")), model).collect()}
    assert all(rows[i]["lang_pred"] == "und" and rows[i]["score"] == 0 and rows[i]["rejected"] for i in (1, 2, 3))
    assert rows[4]["lang_pred"] == "en" and rows[4]["score"] == rows[5]["score"] and rows[6]["rejected"]
    kept = language_id.predict(frame(spark, odd), model, reject=True)
    assert sorted(r["doc_id"] for r in kept.collect()) == [4, 5] and kept.columns == ["doc_id", "text"]
    with pytest.raises(ValueError):
        language_id.predict(frame(spark, odd).withColumn("score", F.lit(1)), model)
    none = language_id.fit_calibrated(docs.where("false"))
    assert {r["lang_pred"] for r in language_id.predict(frame(spark, odd), none).collect()} == {"und"}


def test_rejection_is_calibrated_on_all_labelled_rows(spark, monkeypatch):
    rng = random.Random(2)
    rows = [(i, " ".join("".join(rng.choice(a) for _ in range(rng.randint(2, 5))) for _ in range(40)), k) for i, (k, a) in enumerate([("x", "abcde"), ("y", "vwxyz")] * 150)]
    rows += [(900, "abc", None), (901, None, "x"), (902, "123", "x"), (903, "solo solo", "z")]
    judged, real = [], language_id._own_entropies

    def spy(part, model):
        out = real(part, model)
        judged.append((sorted(r["text"] for r in part.collect()), out.count(), model))
        return out

    monkeypatch.setattr(language_id, "_own_entropies", spy)
    model = language_id.fit_calibrated(frame(spark, rows, "doc_id long, text string, lang string").repartition(3))
    (first, n, _), (second, m, _), (alone, _, _) = judged
    assert n + m == 300 and alone == ["solo solo"] and not set(first) & set(second)
    assert sorted(first + second) == sorted(t for _, t, k in rows if t and k)
    assert np.isfinite(model.sd).all()
    # the thresholds are those of all 300 texts, each judged by the half that it isn't in
    for i, k in enumerate(model.langs[:2]):
        h = [x for part, _, by in judged[:2] for x in by.cross_entropies([t for _, t, y in rows if y == k and t in part and t != "123"], {})[0][:, by.langs.index(k)]]
        assert len(h) == 150 and model.mean[i] == pytest.approx(np.mean(h)) and model.sd[i] == pytest.approx(max(np.std(h), 0.03))


def test_pipeline_calibrates_on_all_labelled_rows(spark, sf, monkeypatch):
    import corpus_pipeline

    docs, judged, real = spark.read.parquet(f"{sf}/documents.parquet"), [], language_id._own_entropies
    monkeypatch.setattr(language_id, "_own_entropies", lambda rows, model: judged.append(rows.count()) or real(rows, model))
    assert corpus_pipeline.language_id(spark, docs, sf).columns == docs.columns
    assert sum(judged) == docs.where("text is not null and lang is not null").count()


def test_language_pieces_are_searched_for_words_once(spark, monkeypatch):
    rng = random.Random(4)
    alphabet = [" ", " ", "\n", ",", ".", "(", "?", "a", "b", "E", "Σ", "ΑΣ", "İ", "ß", "é", "e\u0301", "'", "don't", "-", "_", "1", "½", "中", "\xa0", "ª", "x" * 70]
    texts = ["".join(rng.choice(alphabet) for _ in range(rng.randint(0, 25))) for _ in range(3000)] + [None, "", "?!"]
    assert all([w for p in language_id.pieces(t) for w in language_id.words(p)] == language_id.words(t) for t in texts)
    rows = frame(spark, [(t, "xy"[i % 2], i % 3 == 0) for i, t in enumerate(texts)], "text string, lang string, held boolean").repartition(3)
    counts = language_id.gram_counts(rows, "text", "lang", 5, F.col("held"))
    want = defaultdict(lambda: [0, 0])
    for i, t in enumerate(texts):
        for w in language_id.words(t):
            for g, n in language_id._grams({w: 1}, 5).items():
                want["xy"[i % 2], g][0] += n
                want["xy"[i % 2], g][1] += n * (i % 3 == 0)
    assert {(r["lang"], r["gram"]): [r["n"], r["n_held"]] for r in counts.collect()} == want
    model, seen, real = language_id.LanguageModel.of_counts(counts), [], language_id.words
    monkeypatch.setattr(language_id, "words", lambda t: seen.append(t) or real(t))
    table = {}
    got, letters = model.cross_entropies(texts[:1500], table)
    more, _ = model.cross_entropies(texts, table)
    assert len(seen) <= len({p for t in texts for p in language_id.pieces(t)}) + 1500  # long pieces aren't remembered
    assert np.array_equal(more[:1500], got) and max(map(len, table["known"])) <= 64
    monkeypatch.setattr(language_id, "_TABLE", 50)
    small = {}
    assert all(np.allclose(model.cross_entropies([t], small)[0][0], more[i]) for i, t in enumerate(texts[:300]))
    for i, t in enumerate(texts):
        w = real(t)
        h = -model.score_words(w).astype(float).sum(0) / (sum(map(len, w)) + len(w)) if w else np.zeros(2)
        assert np.allclose(more[i], h, rtol=1e-5) and (i >= 1500 or letters[i] == sum(map(len, w)))
    # many copies of a text cost one search for each distinct piece
    seen.clear()
    model.cross_entropies(["don't (stop) now-"] * 100, {})
    assert len(seen) == 2


def test_grams_of_many_letters():
    rng = random.Random(5)
    kinds = {"few": "abcé中", "many": [chr(0x4E00 + i) for i in range(9000)]}
    for letters in kinds.values():
        words = {"".join(rng.choices(letters, k=rng.randint(1, 9))): rng.randint(1, 5) for _ in range(4000)}
        held = language_id.Counter(dict(list(words.items())[::3]))
        grams, n, n_held = language_id._gram_sums(language_id.Counter(words), held, 5)
        whole, kept = language_id._grams(words, 5), language_id._grams(held, 5)
        assert dict(zip(grams, n.tolist(), strict=True)) == whole and n_held.tolist() == [kept[g] for g in grams]


def test_language_model_holds_all_grams(spark):
    """Over a million n-grams in a language, nearly all of them seen once."""
    rng = random.Random(8)
    texts = [(" ".join("".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=20)) for _ in range(100)), "xx") for _ in range(600)]
    want = set()
    for w in {w for t, _ in texts for w in t.split()}:
        want.update(language_id._grams({w: 1}, language_id.ORDER))
    assert len(want) > 1_000_000
    model = language_id.LanguageModel.fit(frame(spark, [*texts, ("other words", "yy")], "text string, lang string").repartition(4))
    grams = sorted(want)
    keys = language_id._hash(np.frombuffer("".join(grams).encode("utf-32-le"), np.uint32).reshape(-1, language_id.ORDER).astype(np.uint64))
    at = np.minimum(np.searchsorted(model.keys[-1], keys), len(model.keys[-1]) - 1)
    assert (model.keys[-1][at] == keys).all() and not np.isnan(model.logp[-1][at, model.langs.index("xx")]).any()


def test_kneser_ney_probabilities_sum_to_one():
    grams = language_id._grams({"the": 5, "then": 2, "a": 3, "tea": 1}, 3)
    names = sorted(grams)
    codes = np.frombuffer("".join(names).encode("utf-32-le"), np.uint32).reshape(-1, 3).astype(np.uint64)
    tables, root = language_id._kneser_ney(codes, np.array([grams[x] for x in names]), 8)

    def look(s):
        keys, p, b = tables[len(s) - 1]
        h = language_id._hash(np.array([[ord(x) for x in s]], np.uint64))[0]
        i = np.searchsorted(keys, h)
        return (p[i], b[i]) if i < len(keys) and keys[i] == h else (np.nan, 0.0)

    def prob(ctx, ch):
        w = 0.0
        for n in (3, 2, 1):
            p = look((ctx + ch)[-n:])[0]
            if not np.isnan(p):
                return np.exp(w + p)
            if n > 1:
                w += look(ctx[-(n - 1) :])[1]
        return np.exp(w + root)

    chars = sorted({x[-1] for x in names})
    for ctx in ["\x02\x02", "\x02t", "th", "zz"]:
        assert abs(sum(prob(ctx, x) for x in chars) + (8 - len(chars)) * prob(ctx, "?") - 1) < 1e-9


def test_quality(spark):
    docs, labels = spark.read.parquet("/root/testdata/sf0.01/documents.parquet"), spark.read.parquet("/root/testdata/sf0.01/labels.parquet")
    stats = common.staged(quality.with_statistics(docs), "statistics")
    model = quality.fit(stats, labels.where("doc_id % 5 <> 0"))
    got = quality.score(stats, model).join(labels.where("doc_id % 5 = 0"), "doc_id").toPandas()
    good, bad = got[got.quality == 1].score.to_numpy(), got[got.quality == 0].score.to_numpy()
    assert (good[:, None] > bad[None, :]).mean() > 0.97
    odd = frame(spark, [(1, None), (2, ""), (3, "\n\n"), (4, "a " * 40_000), (4, "a")])
    rows = quality.score(quality.with_statistics(odd), model).collect()
    assert len(rows) == 5 and all(0 <= r["score"] <= 1 for r in rows)
    empty = quality.fit(stats, labels.where("false"))
    assert quality.score(stats, empty).agg(F.count_distinct("score")).first()[0] == 1
    assert quality.score(quality.with_statistics(frame(spark, [])), model).count() == 0


@pytest.fixture(scope="module")
def trees():
    return html_extract.train(400)


def test_html_hierarchy_and_entities(trees):
    page = """<html><head><title>T</title><style>p{}</style><script>var a="</p><p>no</p>";</script></head><body><nav><ul><li><a href=/a>Home</a><li><a href=/b>More</a></ul></nav>
    <div class="ad">Buy this now, it is cheap.</div><article><h1>A &amp; B</h1><p>First  paragraph of the story,\n with <b>bold</b> words &eacute; and more of them here.<p>Second one<br>is here as well, and it goes on for a while.</article>
    <section class="comments"><h3>Comments</h3><div class="comment"><p>I liked it a lot, thank you for that.</p></div></section><footer>Copyright 2020</footer></body></html>"""
    text = html_extract.extract(trees, [page, None, "", "<p>", "just text without any tags", "<" * 2000])
    assert text[0] == "A & B\n\nFirst paragraph of the story, with bold words é and more of them here.\n\nSecond one is here as well, and it goes on for a while."
    assert text[1] == text[2] == text[3] == ""


def test_html_held_out_layouts(trees):
    rng = random.Random(77)
    wrong = total = 0
    for _ in range(120):
        nodes = html_extract.parse(html_extract.sample_page(rng))
        for n, x in zip(nodes, trees.log_odds(html_extract.features(nodes))):
            if "data-y=" in n.attrs:
                total += 1
                wrong += (x > 0) != ("data-y=1" in n.attrs)
    assert wrong / total < 0.02


def test_html_query_shape(spark, trees):
    rows = [(1, "u", "<article><p>One two three four five.</p></article>"), (1, "u", "<article><p>One two three four five.</p></article>"), (2, None, None), (3, "v", "<div>" * 3000 + "deep")]
    out = html_extract.extract_main_text(frame(spark, rows, "page_id long, url string, html string"), trees).collect()
    assert len(out) == 4 and all(r["n_chars"] == len(r["text"]) for r in out)
    with pytest.raises(ValueError):
        html_extract.extract_main_text(frame(spark, [], "text string, html string"), trees)


def test_queries_register_and_hashes_match(spark, sf):
    from rederive.llm import queries

    q = queries.queries()
    assert sorted(int(re.match(r"op(\d+)_", k)[1]) for k in q) == list(range(1, 11))
    out = q["op7_substring_dedup"](spark, sf)
    assert out.columns == ["doc_id", "n_words", "n_removed", "kept_sha256"]
    empty = hashlib.sha256(b"").hexdigest()
    assert all(len(r["kept_sha256"]) == 64 and (r["kept_sha256"] == empty or r["n_words"] > r["n_removed"]) for r in out.collect())


def test_pipeline_against_its_stages(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    extra = frame(spark, [(10_001, None, "en", "s", 0), (10_002, "123", "en", "s", 3)], DOC)
    docs = common.staged(docs.union(extra), "docs")
    for name, stage in p.STAGES:
        before, docs = docs, common.staged(stage(spark, docs, sf), name)
        if name != "packing":
            assert docs.columns == before.columns
            assert docs.join(before, "doc_id", "left_anti").count() == 0
        if name == "language_id":
            assert docs.where("doc_id > 10000").count() == 0
        if name == "ngram_join":
            comp = brute_components([(r["doc_id"], r["text"]) for r in before.collect()])
            assert {r["doc_id"] for r in docs.collect()} == {i for i, (_, x) in comp.items() if i == x}
        if name == "decontamination":
            bench = spark.read.parquet(f"{sf}/benchmark.parquet")
            assert decontaminate.leaks(docs, bench).count() == 0
    assert docs.groupBy("sequence_id").agg(F.sum("length").alias("n")).where("n > 1024").count() == 0
