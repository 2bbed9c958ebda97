"""Each operator against brute force on small fixtures, and its edge cases: nulls, empty and long texts, ties,
repeated rows, empty tables, extra columns with clashing names."""

from __future__ import annotations

import base64
import hashlib
import random
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
from cutwatch import _tokenizer_assets as P
import pytest
import tiktoken
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from cutwatch.llm import byte_bpe, components, line_dedup, near_dedup, packing, quality_model, quality_rules, sharding, token_counts, url_filters, vector_search
from cutwatch.sources.scratch import Scratch

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
LONG = " ".join(f"w{i}" for i in range(30_000))
EDGE = [
    (1, None, "en", "a", None), (2, "", None, None, 0), (3, "   \n\t ", "en", None, 5), (4, "one", "en", "a", 3), (5, "one two", "en", "a", 7),
    (6, "one two", "en", "a", 7), (None, "one two", "en", "a", 7), (7, LONG, "de", "b", len(LONG)), (8, "é\x85日本 x\xa0y\u2003z 🙂", "fr", "b", 9), (5, "one two", "en", "a", 7),
    (9, "x" * 3000, "en", "a", 3000), (10, "A B C D E F G H I J\n" * 30, "en", "a", 1),
]


@pytest.fixture(scope="module")
def edge(spark):
    clash = {c: F.lit(7) for c in ("_id", "_text", "n", "shard", "kept", "first", "key", "_row", "n_words", "component", "rank", "_r1", "_r2", "_covers", "_cut", "_kept", "_nth", "_lang", "_source", "_fence", "_s", "__s", "_to", "_own")}
    return spark.createDataFrame(EDGE, SCHEMA).withColumns(clash)


@pytest.fixture(scope="module")
def none(edge):
    return edge.limit(0)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def words(text):
    return re.findall(r"[^\x20\x09-\x0D]+", text or "")


def prose(draw, n, size=60):
    return " ".join(draw.choice(["the", "of", "and", "to"] + [f"w{i}" for i in range(size)]) for _ in range(n))


# sharding


def test_sharding_law_and_groups(spark, docs, edge, none):
    for df in (docs, edge):
        out = sharding.shard(df, shards=5).collect()
        assert len(out) == df.count()
        by = defaultdict(list)
        for r in out:
            by[r["shard"]].append(r.slot)
        sizes = [len(by[s]) for s in range(5)]
        assert max(sizes) - min(sizes) <= 1 and all(sorted(v) == list(range(len(v))) for v in by.values())
    want = {(i, len((x or "").encode()) + 8, None if x is None else zlib.crc32(x.encode())) for i, x, *_ in EDGE}
    assert {(r.doc_id, r["size"], r.text_crc32) for r in out} == want
    assert sharding.shard(none).count() == 0


def test_sharding_keeps_groups_and_splits_a_hot_one(spark):
    rows = [(i, f"text {i // 3}") for i in range(300)] + [(1000 + i, "hot") for i in range(300)] + [(2000 + i, f"alone {i}") for i in range(600)]
    out = sharding.shard(spark.createDataFrame(rows, "doc_id long, text string"), shards=6).filter("doc_id < 2000").withColumn("g", F.when(F.col("doc_id") < 1000, F.floor(F.col("doc_id") / 3)).otherwise(-1))
    spread = {r.g: r.k for r in out.groupBy("g").agg(F.countDistinct("shard").alias("k")).collect()}
    assert spread.pop(-1) <= 4 and sum(k > 1 for k in spread.values()) <= 6


# quality rules


def brute_stats(text):
    w, lines = words(text), [x for x in (text or "").split("\n") if words(x)]
    win = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    c, cover = Counter(win), set()
    for i, x in enumerate(win):
        if c[x] > 1:
            cover |= set(range(i, i + 5))
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text or "")), len(lines) - len(set(lines)), len(cover)


def test_quality_stats(docs, edge, none):
    for df in (docs, edge):
        got = quality_rules.score(df).select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words").collect()
        want = [(r.doc_id, *brute_stats(r.text)) for r in df.collect()]
        assert sorted(map(tuple, got), key=repr) == sorted(want, key=repr)
    assert quality_rules.score(none).count() == 0 and quality_rules.keep(none).columns == none.columns


def test_quality_fences_follow_the_stratum(spark):
    draw = random.Random(1)
    clean = [(i, prose(draw, 80), "en", f"s{i % 2}", 1) for i in range(200)]
    junk = [(1000 + i, " ".join(x + "###" for x in prose(draw, 80).split()), "en", "s0", 1) for i in range(10)]
    code = [(2000 + i, " ".join(x + "|" for x in prose(draw, 80).split()), "en", "code", 1) for i in range(100)]
    df = spark.createDataFrame(clean + junk + code, SCHEMA)
    kept = {r.doc_id for r in quality_rules.keep(df).collect()}
    assert {r[0] for r in clean} <= kept and not {r[0] for r in junk} & kept and {r[0] for r in code} <= kept


def test_upper_fences_are_set_by_the_stratum(spark):
    """A text far outside its stratum but under the fixed floors goes; the same text stays where it is usual."""
    draw = random.Random(3)
    shout = lambda n, k: " ".join(x.upper() if i < k else x for i, x in enumerate(f"word{draw.randint(100, 999)}" for _ in range(n)))
    calm = [(i, shout(200, draw.randint(0, 4)), "en", "calm", 1) for i in range(100)]
    loud = [(1000 + i, shout(200, draw.randint(30, 90)), "en", "loud", 1) for i in range(100)]
    odd = [(2000, shout(200, 80), "en", "calm", 1), (2001, shout(200, 80), "en", "loud", 1), (2002, shout(12, 1), "en", "calm", 1)]
    df = spark.createDataFrame(calm + loud + odd, SCHEMA)
    kept = {r.doc_id for r in quality_rules.keep(df).collect()}
    assert kept == {r[0] for r in calm + loud + odd} - {2000}
    assert {r.doc_id for r in quality_rules.score(df).filter("kept").collect()} == kept
    told = quality_rules.decisions(df).filter("rate = 'shout_rate'").first()
    assert (told.strata, told.by_sketch, told.rejected_by_sketch, told.rejected_fixed, told.changed) == (2, 2, 1, 0, 1)


def test_sketches_merge(spark):
    df = spark.createDataFrame([(i % 2, i, 100, 1, 1, 1, 1, 1, i) for i in range(400)], "k int, n_symbols long, n_words long, n_dup_lines long, n_lines long, n_repeat_words long, n_echo_words long, n_capitals long, word_chars long")
    parts = quality_rules.sketch(df, ["k"]).groupBy("rate", "bucket").agg(F.sum("n").alias("n"))
    assert parts.exceptAll(quality_rules.sketch(df, []).select("rate", "bucket", "n")).count() == 0


# near duplicates


def brute_components(rows, width, percent=80):
    def shingles(t):
        w = words(re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        return {tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set()

    sets = [(i, shingles(t)) for i, t in rows]
    parent = {i: i for i, _ in sets}

    def find(a):
        while parent[a] != a:
            a = parent[a]
        return a

    for x, (i, a) in enumerate(sets):
        for j, b in sets[:x]:
            if a and b and min(len(a), len(b)) * 100 >= max(len(a), len(b)) * percent and 100 * len(a & b) >= percent * len(a | b):
                p, q = find(i), find(j)
                parent[max(p, q)] = min(p, q)
    return {i: (len(s), find(i)) for i, s in sets}


@pytest.mark.parametrize("width", [2, 5])
def test_near_duplicates_equal_brute_force(docs, width):
    want = brute_components([(r.doc_id, r.text) for r in docs.collect()], width)
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.near_duplicates(docs, width=width).collect()}
    assert got == want


def test_near_duplicates_in_a_large_cloud(spark):
    draw = random.Random(5)
    base = prose(draw, 120, 4000).split()
    rows = []
    for i in range(150):
        own = list(base)
        for at in draw.sample(range(120), draw.choice([1, 2, 4, 6, 9, 12])):
            own[at] = f"v{draw.randrange(400)}"
        rows.append((i, " ".join(own)))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in near_dedup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), width=2).collect()}
    assert got == brute_components(rows, 2)
    assert len({c for _, c in got.values()}) > 1


def test_near_duplicates_edge_cases(edge, none):
    got = [(r.doc_id, r.n_shingles, r.component_id, r.kept) for r in near_dedup.near_duplicates(edge, width=2).collect()]
    assert len(got) == len(EDGE)
    assert {x for x in got if x[0] in (1, 2, 5, 6, None)} == {(1, 0, 1, True), (2, 0, 2, True), (5, 1, 5, True), (6, 1, 5, False), (None, 1, None, True)}
    assert near_dedup.near_duplicates(none).count() == 0
    one = near_dedup.keep_one(edge, width=2)
    assert one.columns == edge.columns and Counter(r.doc_id for r in one.collect())[5] == 1


def test_minima_and_maxima_agree_as_often_as_sets(spark):
    draw = np.random.default_rng(3)
    sign = near_dedup.Signer(200, 5, 1)
    a = draw.integers(0, 2**63, 400).astype(np.uint64)
    b = np.unique(np.concatenate([a[:300], draw.integers(0, 2**63, 100).astype(np.uint64)]))
    assert (sign(np.unique(a)) == sign(b)).mean() == pytest.approx(300 / 500, abs=0.08)


def test_components(spark):
    draw = random.Random(2)
    pairs = [(draw.randrange(300), draw.randrange(300)) for _ in range(200)] + [(i, i + 1) for i in range(1000, 1040)] + [(5, 5), (None, 3)]
    got = {r.node: r.component for r in components.components(spark.createDataFrame(pairs, "a long, b long"), Scratch(spark, "t")).collect()}
    near = defaultdict(set)
    for a, b in pairs:
        if a is not None and a != b:
            near[a].add(b), near[b].add(a)
    for v in near:
        seen, todo = {v}, [v]
        while todo:
            todo += [x for x in near[todo.pop()] if x not in seen and not seen.add(x)]
        assert got[v] == min(seen)
    assert got.keys() == near.keys()


# vectors


def test_vector_search_equals_brute_force(spark):
    draw = np.random.default_rng(0)
    vs = draw.normal(0, 1, (600, 8)).round(3).tolist()
    rows = list(enumerate(vs)) + [(700, None), (701, [float("nan")] * 8), (702, [1.0, None] * 4), (None, vs[0]), (703, []), (704, vs[3]), (704, vs[3]), (705, [1.0, 2.0]), (706, [2.0, 1.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    ints = {i: np.floor(256 * np.array(v, dtype=np.float32).astype(float)).astype(int) for i, v in rows if i is not None and i not in (700, 701, 702, 703)}
    asked = [i for i in ints if i % 50 == 0 or i in (704, 705)]
    want = set()
    for i in asked:
        scored = sorted((-int(ints[i] @ ints[j]), j) for j in ints if j != i and len(ints[j]) == len(ints[i]))[:5]
        want |= {(i, n + 1, j, -s) for n, (s, j) in enumerate(scored)}
    queries = spark.createDataFrame([(i,) for i in asked], "_id long")
    index = vector_search.Index(df.withColumns({c: F.lit(7) for c in ("_id", "v", "dim", "dist", "away")}))
    assert {tuple(r) for r in index.search(queries, 5).collect()} == want
    assert 0 < index.visited[0].value <= index.visited[1].value
    narrow = vector_search.Index(df.filter("vec_id < 100").withColumn("vec_id", F.col("vec_id").cast("int")))
    assert narrow.search(queries, 5).count() == 5 * sum(i < 100 for i in asked)
    with pytest.raises(ValueError):
        vector_search.Index(df.withColumn("vec_id", F.col("vec_id").cast("string")))
    assert vector_search.Index(df.limit(0)).search(queries.limit(0), 5).count() == 0


def test_vector_search_stops_early(spark):
    """Vectors in tight bundles: most annuli are left out."""
    draw = np.random.default_rng(1)
    centres = draw.normal(0, 1, (20, 6))
    vs = (centres[np.arange(4000) % 20] + draw.normal(0, 0.01, (4000, 6))).round(4).tolist()
    df = spark.createDataFrame(list(enumerate(vs)), "vec_id long, embedding array<double>")
    index = vector_search.Index(df, scale=4096)
    got = index.search(df.filter("vec_id % 100 = 0").select(F.col("vec_id").alias("_id")), 5).collect()
    ints = np.floor(4096 * np.array(vs)).astype(np.int64)
    for i in range(0, 4000, 100):
        scores = ints @ ints[i]
        want = sorted((-int(x), j) for j, x in enumerate(scores) if j != i)[:5]
        assert [(-r.score, r.vec_id) for r in sorted(got, key=lambda r: r["rank"]) if r.query_id == i] == want
    assert index.visited[0].value < 0.5 * index.visited[1].value


# tokens


def greedy(word, first, inner):
    n = i = 0
    while i < len(word):
        j = next((j for j in range(len(word), i, -1) if word[i:j] in (inner if i else first)), None)
        if j is None:
            return -1
        i, n = j, n + 1
    return n


def test_longest_match_equals_greedy():
    draw = random.Random(3)
    piece = lambda: bytes(draw.choice(b"abc") for _ in range(draw.randint(1, 5)))
    for _ in range(60):
        first, inner = {piece() for _ in range(6)}, {piece() for _ in range(6)}
        m = token_counts.LongestMatch(sorted(first), sorted(inner))
        for _ in range(40):
            w = bytes(draw.choice(b"abc") for _ in range(draw.randint(1, 9)))
            assert m.count(w) == greedy(w, first, inner)


def test_token_counts(docs, edge, none):
    first, inner = map(set, token_counts.pieces_of(byte_bpe.load_ranks(P.path("byte_bpe_50k.tiktoken"))))
    for df in (docs.limit(20), edge.filter("n_chars < 100 or n_chars is null")):
        want = sorted(((r.doc_id, len(words(r.text)), sum(greedy(w.encode(), first, inner) for w in words(r.text)), 0) for r in df.collect()), key=repr)
        assert sorted(map(tuple, token_counts.token_counts(df).collect()), key=repr) == want
    assert token_counts.token_counts(none).count() == 0


# lines


def brute_lines(rows):
    seen, out = set(), {}
    for i, text in rows:
        lines = text.split("\n")
        held = [(n, x.strip(" \t\n\x0b\x0c\r")) for n, x in enumerate(lines) if words(x)]
        gone = set()
        for k in range(len(held) - 2):
            key = tuple(x for _, x in held[k : k + 3])
            if key in seen:
                gone |= set(range(held[k][0], held[k + 2][0] + 1))
            seen.add(key)
        out[i] = "\n".join(x for n, x in enumerate(lines) if n not in gone)
    return out


def test_line_dedup_equals_brute_force(spark):
    draw = random.Random(7)
    rows = [(i, "\n".join(draw.choice(["a", "b", " c ", "", "d e"]) for _ in range(draw.randint(0, 12)))) for i in range(80)]
    got = line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string"))
    assert {r.doc_id: r.text for r in got.collect()} == brute_lines(rows)


def test_line_dedup_edge_cases(edge, none):
    out = line_dedup.dedup_lines(edge, removed="gone")
    assert out.columns == [*edge.columns, "gone"] and out.count() == len(EDGE)
    got = {r.doc_id: r for r in out.collect()}
    assert got[1].text is None and got[2].text == "" and got[7].text == LONG and got[10].text == "A B C D E F G H I J\n" and got[10].gone == 29
    assert line_dedup.dedup_lines(none).count() == 0


# byte-level BPE


def test_bpe_equals_the_library(docs, edge, none):
    ranks = byte_bpe.load_ranks(P.path(byte_bpe.RANKS))
    lib = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    for df in (docs.limit(50), edge):
        want = []
        for r in df.collect():
            ids = np.array(lib.encode_ordinary(r.text or ""), dtype="<u4").tobytes()
            want.append((r.doc_id, len(ids) // 4, hashlib.sha256(ids).hexdigest(), hashlib.sha256((r.text or "").encode()).hexdigest()))
        assert sorted(map(tuple, byte_bpe.round_trip(df).collect()), key=repr) == sorted(want, key=repr)
    assert byte_bpe.round_trip(none).count() == 0


def test_bpe_cuts_chunks_where_words_end():
    ranks = byte_bpe.load_ranks(P.path(byte_bpe.RANKS))
    lib = tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})
    table = byte_bpe.Chunks(byte_bpe.WordFold(ranks, P.PATTERN))
    for x in ["a\x1cb  \x1d c\x85d\xa0e\u1680\u3000 f  g", "don't I'll  \n\n x\n y  ", "x" * 300 + "ab" * 500, "日本語 123 ½²", "\u200b\ufeff a", "a'S'Re 'll", "\r\n\r\n a", "🙂 👍🏽x", "<|endoftext|> b"]:
        assert np.frombuffer(table.ids(x), "<u4").tolist() == lib.encode_ordinary(x)


def test_bpe_by_higher_order_functions(spark):
    ranks = {k: v for k, v in byte_bpe.load_ranks(P.path(byte_bpe.RANKS)).items() if len(k) == 1 or v < 3000}
    own = ["", "a", "the", " there", "encyclopedia", "日本", "zzzzzz", " don"]
    got = spark.createDataFrame([(w,) for w in own], "w string").select("w", byte_bpe.encode_words(F.col("w"), ranks).alias("ids")).collect()
    assert {r.w: r.ids for r in got} == {w: byte_bpe.fold(w.encode(), ranks) if w else [] for w in own}


# quality model


def test_quality_model_learns(spark, docs):
    draw = random.Random(1)
    rows = [(i, prose(draw, 60) if i % 3 else " ".join(x + "%%%" for x in prose(draw, 60).split())) for i in range(400)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 3 > 0)) for i in range(400)] + [(5, None), (None, 1), (7, 9)], "doc_id long, quality int")
    model = quality_model.fit(df, labels.filter(~quality_model.held_out()))
    got = df.select("doc_id", quality_model.held_out().alias("h"), quality_model.scores(df, model).alias("s")).filter("h").collect()
    right = [(r.s >= 0.5) == (r.doc_id % 3 > 0) for r in got]
    assert len(right) > 50 and np.mean(right) > 0.95 and all(0 <= r.s <= 1 for r in got)
    assert {r.doc_id for r in got} == {i for i in range(400) if zlib.crc32(str(i).encode()) % 5 == 0}


def test_quality_model_edge_cases(spark, edge, none):
    no = spark.createDataFrame([], "doc_id long, quality int")
    model = quality_model.fit(edge, no)
    assert [r.s for r in edge.select(quality_model.scores(edge, model).alias("s")).collect()] == [0.5] * len(EDGE)
    assert none.select(quality_model.scores(none, quality_model.fit(none, no)).alias("s")).count() == 0


def test_word_vectors_equal_a_plain_count(spark):
    """Context sums against loops over tokens and their neighbours."""
    draw = random.Random(5)
    texts = [prose(draw, draw.randint(0, 40), 15) + draw.choice(["", " NASA 42 ...", "é" * 60 + " " + "x" * 80]) for _ in range(30)] + [None, ""]
    places, signs = quality_model.index_vectors()
    want = np.zeros((quality_model.SLOTS, quality_model.DIM))
    for text in texts:
        own = quality_model.token_slots((text or "").encode())
        for i, a in enumerate(own):
            for j in range(max(0, i - quality_model.REACH), min(len(own), i + quality_model.REACH + 1)):
                if i != j:
                    np.add.at(want[a], places[own[j]], signs[own[j]])
    size = np.linalg.norm(want, axis=1, keepdims=True)
    got = quality_model.word_vectors(spark.createDataFrame([(x,) for x in texts], "text string").repartition(5), "text")
    assert np.allclose(got, want / np.where(size > 0, size, 1), atol=1e-6)


def test_long_tokens_are_read_whole():
    a, b = (quality_model.token_slots(b"a" * 50 + x) for x in (b"b", b"c"))
    assert a.tolist() != b.tolist()


# URLs


def test_url_parts_and_explicit_rules(spark):
    cases = {
        None: ("", "", None, "allow"), "no scheme/en/": ("", "", None, "allow"), "http://A.Example.COM/en/7?x": ("a.example.com", "/en/7", "example.com/en/7", "allow"),
        "https://x.com/en/5": ("x.com", "/en/5", "com/en/", "block"), "http://notcom/en/": ("notcom", "/en/", None, "allow"), "ftp://a.example.net/de/81#t": ("a.example.net", "/de/81", "example.net/de/8", "block"),
        "http://b.net/de/1": ("b.net", "/de/1", "net/de/", "allow"), "x://org?/es/": ("org", "", None, "allow"), "x://org/es/": ("org", "/es/", "org/es/", "block"), "http://com": ("com", "", None, "allow"),
    }
    pages = spark.createDataFrame([(i, u) for i, u in enumerate(cases)] + [(0, None), (None, "http://b.net/de/1")], "page_id long, url string")
    no = spark.createDataFrame([], "tokens array<string>, confidence double, support double")
    got = {r.page_id: (r.host, r["path"], r.rule, r.verdict) for r in url_filters.judge(pages, no).collect()}
    assert got == {**dict(enumerate(cases.values())), None: cases["http://b.net/de/1"]}


def test_url_rules_are_mined(spark):
    rows = [(i, f"http://s{i % 7}.example.org/{'casino' if i % 4 == 0 else 'news'}/{i}?ref=x", i % 4 == 0) for i in range(400)] + [(900, None, True)]
    df = spark.createDataFrame(rows, "page_id long, url string, bad boolean")
    rules = url_filters.mine(df, min_support=0.01)
    assert [sorted(r.tokens) for r in rules.collect()] == [["p:casino"]]
    out = url_filters.judge(df, rules, given=[("allow", "s0.example.org", "/")])
    assert out.filter("(verdict = 'block') <> (path like '/casino%' and not host like 's0.%')").count() == 0
    assert url_filters.judge(df.limit(0), url_filters.mine(df.limit(0))).count() == 0


def test_url_rules_may_be_long(spark):
    """Five segments together are bad, any four are not."""
    every = ["ab", "cd", "ef", "gh", "ij"]
    rows = [(f"http://s{k}x{i}/{'/'.join(x for j, x in enumerate(every) if j != i)}", i == 5) for i in range(6) for k in range(40)]
    df = spark.createDataFrame(rows, "url string, bad boolean")
    assert [sorted(r.tokens) for r in url_filters.mine(df, min_support=0.05).collect()] == [[f"p:{x}" for x in every]]


def test_url_mining_ends_on_long_paths(spark):
    """A path of 26 parts in a small table, and one that is frequent: either of its parts alone tells as much."""
    path = "/".join(f"a{chr(97 + i)}" for i in range(26))
    few = spark.createDataFrame([(f"http://x{i}.org/{path if i == 3 else 'b'}", i % 2 == 0) for i in range(20)], "url string, bad boolean")
    assert url_filters.mine(few).count() == 0
    many = spark.createDataFrame([(f"http://x{i}.org/{path if i % 4 == 0 else 'b'}", i % 4 == 0) for i in range(200)], "url string, bad boolean")
    rules = url_filters.mine(many, min_support=0.01).collect()
    assert sorted(r.tokens for r in rules) == [[f"p:a{chr(97 + i)}"] for i in range(26)] and {r.confidence for r in rules} == {1.0}
    assert url_filters.judge(many.withColumns({c: F.lit(7) for c in ("_id", "_url", "_x", "host", "path", "_best", "row")}), url_filters.mine(many, min_support=0.01), id="row").filter("verdict = 'block'").count() == 50


# packing


def test_packing_covers_all_ids(docs, edge, none):
    lib = Tokenizer.from_file(P.path(packing.VOCABULARY))
    lib.encode_special_tokens = True
    for df, size in ((docs, 1024), (edge.repartition(2), 64)):
        rows = packing.pack(df, size=size, max_open=8).collect()
        want = Counter()
        for r in df.collect():
            want[(r.doc_id, tuple(lib.encode(r.text or "", add_special_tokens=False).ids + [0]))] += 1
        by, windows = defaultdict(list), defaultdict(list)
        for r in rows:
            by[r.doc_id].append(r), windows[r.sequence_id].append(r)
            assert r.length == len(r.ids) and r.ids_crc32 == zlib.crc32(np.array(r.ids, dtype="<u4").tobytes())
        assert sum(r.length for r in rows) == sum(len(k[1]) * n for k, n in want.items())
        for (i, ids), n in want.items():
            if sum(v for k, v in want.items() if k[0] == i) == 1:
                own = sorted(by[i], key=lambda r: r.start)
                assert [x for r in own for x in r.ids] == list(ids) and all(r.doc_tokens == len(ids) for r in own)
        fill = []
        for w in windows.values():
            w.sort(key=lambda r: r.offset)
            assert [r.offset for r in w] == [sum(x.length for x in w[:n]) for n in range(len(w))]
            fill.append(sum(r.length for r in w))
        assert all(f == size or f & (f - 1) == 0 for f in fill)
    assert packing.pack(none).count() == 0


def test_packing_finds_added_tokens(spark):
    lib = Tokenizer.from_file(P.path(packing.VOCABULARY))
    texts = ["a <|endoftext|> b", "<|endoftext|>", "x<|endoftext|><|endoftext|>  y\n", "<|endoftext|", "<|<|endoftext|>|>", "don't  <|endoftext|>s", "plain text"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    spread = {}
    for r in sorted(packing.pack(df.coalesce(1)).collect(), key=lambda r: r.start):
        spread[r.doc_id] = spread.get(r.doc_id, []) + list(r.ids)
    assert spread == {i: lib.encode(t, add_special_tokens=False).ids + [0] for i, t in enumerate(texts)}


def test_packing_levels_follow_the_sum_of_squares():
    p = packing.Packer(10, 100)
    draw = random.Random(2)
    for i in range(400):
        r = draw.randint(1, 9)
        before = [len(x) for x in p.at_level]

        def cost(h, r=r, before=before):
            n = list(before)
            if h:
                n[h] -= 1
            if h + r < 10:
                n[h + r] += 1
            return sum(x * x for x in n[1:10])

        allowed = [0] + [h for h in range(1, 11 - r) if before[h]]
        assert cost(p._level(r)) == min(map(cost, allowed))
        list(p.add(i, b"\1\0\0\0" * r))


def test_encoder_formats_agree(docs):
    with open(P.path(packing.RANKS), "rb") as f:
        assert len({base64.b64decode(x.split()[0]) for x in f}) == 50_256


# registered queries


def test_registered_sharding_and_sql_types(spark, sf, docs):
    import __spark_entry__

    assert all(isinstance(v, str) for v in __spark_entry__.oracle_sql().values())
    got = __spark_entry__.queries()["op1_sharding"](spark, sf).toPandas()
    texts = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    assert sorted(got.doc_id) == sorted(texts) and set(got.law) == {"rows"} and got.grown_shard.isna().all() and got.shard.between(0, 23).all()
    for r in got.itertuples():
        raw = (texts[r.doc_id] or "").encode()
        assert r.size == len(raw) + 8 and (texts[r.doc_id] is None or r.text_crc32 == zlib.crc32(raw))
    sizes = got.groupby("shard").size().reindex(range(24), fill_value=0)
    assert sizes.max() - sizes.min() <= 1
    assert all(sorted(g) == list(range(len(g))) for _, g in got.groupby("shard")["slot"])


def test_registered_near_dedup_equals_brute_force(spark, sf, docs):
    import __spark_entry__

    got = {r.doc_id: (r.n_shingles, r.component_id) for r in __spark_entry__.queries()["op3_near_dedup"](spark, sf).collect()}
    assert got == brute_components([(r.doc_id, r.text) for r in docs.collect()], 2)


def test_blocks_count_overlaps():
    draw = np.random.default_rng(2)
    sets = [np.unique(draw.integers(0, 9000, draw.integers(1, 6000)).astype(np.uint64)) for _ in range(9)]
    got = near_dedup._overlaps(sets[:4], sets[4:])
    assert got.tolist() == [[len(np.intersect1d(x, y)) for y in sets[4:]] for x in sets[:4]]


def test_signature_deals_a_functions_two_values_apart():
    sign = near_dedup.Signer(near_dedup.BANDS, near_dedup.ROWS, near_dedup.SEED)
    n, band = len(sign.odd), np.arange(len(sign.deal)) // near_dedup.ROWS
    place = {int(x): int(b) for x, b in zip(sign.deal, band, strict=True)}
    assert sorted(place) == list(range(2 * n)) and all(place[j] != place[n + j] for j in range(n))


def test_worker_tables_are_bounded():
    from cutwatch.llm.memo import Memo, kept

    table = kept("one", "x", lambda: Memo(len, limit=2000))
    for i in range(100):
        table.trim()
        assert table[f"word{i}"] == len(f"word{i}")
    assert len(table) < 12 and kept("one", "x", dict) is table
    assert kept("two", "y", dict) == {} and kept("one", "x", dict) is not table
