"""Each operator against brute force, an exact round trip or held-out accuracy, and its edge cases."""

import glob
import hashlib
import html as entities
import os
import random
import re
import zlib
from collections import Counter
from fractions import Fraction

import duckdb
import numpy as np
import pandas as pd
import pytest
from pyspark.sql import functions as F

from adjwalk.llm import decontaminate, html_text, jaccard_join, license_scan, octets, registry, rule_ensemble, source_mix, suffix_dedup, url_filter, vector_search, warc
from adjwalk.llm.components import components, extend, neighbourhoods
from adjwalk.llm.induced import sort_suffixes
from adjwalk.llm.tables import shared_folder

from tests.test_queries import canonical

DOCS = "doc_id long, text string, lang string, source string, n_chars long, score double, best_item string, `odd name` int"
WORDS = [f"w{k}" for k in range(400)]


def made_documents(seed=1, n=60):
    """Copies, near copies, shared passages, nulls, blanks and long words under clashing extra columns."""
    rng = random.Random(seed)
    texts, passage = [], " ".join(rng.choices(WORDS, k=40))
    for i in range(n):
        kind = i % 10
        if kind == 0 or not texts:
            texts.append(" ".join(rng.choices(WORDS, k=rng.choice([1, 2, 3, 30, 120, 300]))))
        elif kind == 1:
            texts.append(rng.choice(texts))
        elif kind in (2, 3, 4):
            words = (rng.choice(texts) or "x").split(" ")
            for _ in range(rng.choice([1, 1, 2, 8])):
                words[rng.randrange(len(words))] = rng.choice(WORDS)
            texts.append(" ".join(words))
        elif kind == 5:
            texts.append(f"{' '.join(rng.choices(WORDS, k=20))}\n{passage} {' '.join(rng.choices(WORDS, k=20))}")
        elif kind == 6:
            texts.append([None, "", " \t\n", "aé日本" * 60, "ab" * 400][i // 10 % 5])
        elif kind == 7:
            texts.append("A b  C\x0bd " + " ".join(rng.choices(WORDS[:12], k=60)))
        else:
            texts.append(" ".join(rng.choices(WORDS, k=rng.choice([8, 15, 60]))))
    sources = ["a", "b", "Z", "é", None]
    return [(i * 3, t, "en", sources[i % 5] if i % 3 else "a", len(t or ""), 1.0, "x", 1) for i, t in enumerate(texts)]


@pytest.fixture(scope="module")
def docs(spark):
    return spark.createDataFrame(made_documents(), DOCS).repartition(5)


@pytest.fixture(scope="module")
def no_docs(spark):
    return spark.createDataFrame([], DOCS)


def rows(df):
    return {r[0]: tuple(r)[1:] for r in df.collect()}


# Suffix-array dedup ---------------------------------------------------------------------------------


def brute_suffixes(strings):
    text, suffixes = [], []
    for s in strings:
        base = len(text)
        suffixes += [(s[i:], base + i) for i in range(len(s))]
        text += [c + 1 for c in s] + [0]
    suffixes.sort()
    common = [0] if suffixes else []
    for (a, _), (b, _) in zip(suffixes, suffixes[1:]):
        n = next((k for k, (x, y) in enumerate(zip(a, b)) if x != y), min(len(a), len(b)))
        common.append(min(n, 255))
    return np.array(text), [s for s, _ in suffixes], common


def test_induced_sorting_against_sorting():
    rng = random.Random(3)
    for _ in range(150):
        letters = rng.choice([1, 2, 3, 9, 200])
        strings = [bytes(rng.randrange(letters) for _ in range(rng.choice([0, 1, 4, 12, 60, 400]))) for _ in range(rng.randint(1, 6))]
        text, want, common = brute_suffixes(strings)
        order, got = sort_suffixes(text, memory=rng.choice([64, 1 << 20]))  # 64 bytes: everything goes to disk
        assert [bytes(int(x) - 1 for x in text[i : i + int(np.argmax(text[i:] == 0))]) for i in order] == want
        assert list(got) == common
    assert len(sort_suffixes(np.zeros(0, int))[0]) == 0


def test_recursion_is_taken():
    rng = np.random.default_rng(0)
    strings = [bytes(rng.integers(0, 3, 40_000, dtype=np.uint8)) for _ in range(20)]
    text = np.concatenate([np.append(np.frombuffer(s, np.uint8).astype(np.int32) + 1, 0) for s in strings])
    order, common = sort_suffixes(text)
    assert len(order) == 800_000
    raw = text.astype(np.uint8).tobytes()
    at = rng.integers(1, len(order), 2000)
    for k in at.tolist():
        a, b = raw[order[k - 1] : order[k - 1] + 300].split(b"\0")[0], raw[order[k] : order[k] + 300].split(b"\0")[0]
        assert a <= b and common[k] == min(255, len(os.path.commonprefix([a, b])))


def brute_repeats(pairs, window):
    seen, out = set(), {}
    for i, t in sorted(pairs):
        b = (t or "").encode()
        mark = bytearray(len(b))
        for p in range(len(b) - window + 1):
            if b[p : p + window] in seen:
                mark[p : p + window] = b"\1" * window
            else:
                seen.add(b[p : p + window])
        kept = bytes(x for x, m in zip(b, mark) if not m)
        spans = sum(1 for k in range(len(b)) if mark[k] and (not k or not mark[k - 1]))
        out[i] = (len(b), sum(mark), spans, hashlib.sha256(kept).hexdigest())
    return out


@pytest.mark.parametrize("window,gram", [(100, 24), (30, 8), (12, 12)])
def test_repeats(docs, window, gram):
    assert rows(suffix_dedup.digest_repeats(docs, window=window, gram=gram)) == brute_repeats([(r[0], r[1]) for r in made_documents()], window)


def test_repeats_in_shards_beyond_memory(docs):
    got = rows(suffix_dedup.digest_repeats(docs, window=30, gram=8, memory=2000))
    assert got == brute_repeats([(r[0], r[1]) for r in made_documents()], 30)


def test_repeats_in_one_long_text(spark):
    rng = random.Random(5)
    long = "".join(rng.choices("abcdefgh ", k=30_000)) + "xyz" * 5000
    df = spark.createDataFrame([(1, long), (2, long[5000:9000]), (3, None)], "doc_id long, text string")
    assert rows(suffix_dedup.digest_repeats(df)) == brute_repeats([(1, long), (2, long[5000:9000]), (3, None)], 100)


def test_null_and_repeated_ids(spark):
    text, other = "abcdefghij" * 30 + "k", "lmnop qrstu " * 40
    df = spark.createDataFrame([(1, text), (1, text), (None, text + "!"), (None, None), (2, other), (2, text)], "doc_id long, text string")
    got = sorted(map(tuple, suffix_dedup.digest_repeats(df).collect()), key=str)
    assert [r[0] for r in got].count(None) == 2 and len(got) == 6
    first = [r for r in got if r[0] == 1]
    own = brute_repeats([(1, text)], 100)[1]
    assert [r[1:] for r in first] == [own, own]
    assert suffix_dedup.strip_repeats(df).count() == 6
    linked = sorted(map(tuple, jaccard_join.jaccard_components(spark.createDataFrame([(5, "a b c d e"), (None, "a b c d e"), (None, "x y"), (5, "a b c d e")], "doc_id long, text string")).collect()), key=str)
    assert linked == [(5, 2, 5), (5, 2, 5), (None, 1, None), (None, 2, 5)]


def test_strip_repeats_keeps_columns(docs, no_docs):
    out = suffix_dedup.strip_repeats(docs)
    assert out.columns == docs.columns and out.count() == docs.count()
    want = brute_repeats([(r[0], r[1]) for r in made_documents()], 100)
    for r in out.collect():
        if want[r["doc_id"]][1] == 0:
            assert r["text"] == next(x[1] for x in made_documents() if x[0] == r["doc_id"])
    assert suffix_dedup.digest_repeats(no_docs).count() == 0


# WARC -----------------------------------------------------------------------------------------------


def made_pages():
    body = "é" * 700
    return [(1, "http://a/x", body), (2, None, body), (3, "http://a/\ty", body), (4, "u", None), (5, "u", ""), (6, "u", "s" * 999), (7, "u", "s" * 999), (8, "http://big", "0123456789" * 40_000), (9, "", body + "!")]


def test_warc_round_trip(spark):
    pages = spark.createDataFrame(made_pages(), "page_id long, url string, html string").withColumn("size", F.lit("x")).withColumn("digest", F.lit(1))
    folder = "file://" + shared_folder(spark, "warc").removeprefix("file:")
    segments = warc.write_archives(pages, folder, segment=1000)
    chunks = warc.read_archives(segments, folder, chunk=4096)
    bodies = {}
    for r in chunks.orderBy("page_id", "chunk_no").collect():
        bodies[r["page_id"]] = bodies.get(r["page_id"], b"") + (r["body"] or b"")
        assert r["n_bytes"] <= 8192
    got = rows(warc.digest_records(chunks))
    for i, _, html in made_pages():
        raw = (html or "").encode()
        revisit = i in (1, 2)
        assert got[i] == (len(raw), hashlib.sha1(raw).hexdigest(), "revisit" if revisit else "response", 3 if revisit else None)
        assert bodies[i] == (b"" if revisit else raw)
    assert warc.digest_records(warc.read_archives(warc.write_archives(pages.limit(0), folder), folder)).count() == 0


# Vectors --------------------------------------------------------------------------------------------


def brute_nearest(ids, x, k=20):
    out = {}
    for i in np.flatnonzero(ids % 20 == 0):
        scores = (x * x[i]).sum(axis=1)
        order = [j for j in np.lexsort((ids, -scores)) if ids[j] != ids[i]][:k]
        out[int(ids[i])] = [(int(ids[j]), float(scores[j])) for j in order]
    return out


def search(df):
    found = {}
    queries = df.where("vec_id % 20 = 0").select(F.col("vec_id").alias("query_id"), "embedding")
    for r in vector_search.search(df, queries).orderBy("query_id", "rank").collect():
        found.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    return found


@pytest.mark.parametrize("n", [1, 7, 400, 3000])
def test_vector_search(spark, n):
    rng = np.random.default_rng(n)
    x = rng.normal(size=(n, 17)).astype(np.float32) * rng.uniform(0.5, 2, (n, 1)).astype(np.float32)
    x[n // 2 : n // 2 + n // 3] = x[0]  # one vector in a third of the rows
    given = [(i, [float(v) for v in row]) for i, row in enumerate(x)]
    given += [(100_000, None), (100_020, [0.0] * 17), (100_040, [1.0] * 16 + [float("nan")]), (100_060, [None] + [1.0] * 16), (100_080, [1.0])]
    got = search(spark.createDataFrame(given, "vec_id long, embedding array<float>"))
    want = brute_nearest(np.arange(n), x.astype(float))
    assert {q for q in want if want[q]} == set(got)
    hits = total = 0
    for q, near in got.items():
        assert len(near) == len(want[q])
        hits += len({v for v, _ in near} & {v for v, _ in want[q]})
        total += len(near)
        for v, s in near:
            assert s == pytest.approx(float((x[v].astype(float) * x[q].astype(float)).sum()), abs=1e-9)
        assert near == sorted(near, key=lambda p: (-p[1], p[0]))
    assert total == 0 or hits / total >= 0.9


def test_vector_search_without_rows(spark):
    assert search(spark.createDataFrame([], "vec_id long, embedding array<float>")) == {}


# Jaccard join ---------------------------------------------------------------------------------------


def brute_components(pairs, size, t):
    sets = {}
    for i, text in pairs:
        w = re.findall(r"[^\x20\x09-\x0D]+", (text or "").translate({c: c + 32 for c in range(65, 91)}))
        sets[i] = {tuple(w[k : k + size]) for k in range(len(w) - size + 1)} if len(w) >= size else ({tuple(w)} if w else set())
    parent = {i: i for i in sets}

    def root(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in sets:
        for j in sets:
            if i < j and sets[i] and sets[j]:
                both = len(sets[i] & sets[j])
                if t.denominator * both >= t.numerator * (len(sets[i]) + len(sets[j]) - both):
                    a, b = sorted((root(i), root(j)))
                    parent[b] = a
    return {i: (len(sets[i]), root(i)) for i in sets}


@pytest.mark.parametrize("size,t", [(4, Fraction(85, 100)), (5, Fraction(8, 10)), (1, Fraction(6, 10))])
def test_jaccard_components(docs, size, t):
    assert rows(jaccard_join.jaccard_components(docs, size, t)) == brute_components([(r[0], r[1]) for r in made_documents()], size, t)


def test_jaccard_family_of_near_copies(spark):
    rng = random.Random(9)
    base = [f"b{k}" for k in range(120)]
    texts = []
    for i in range(150):
        words = list(base)
        for _ in range(rng.choice([1, 2, 3, 5])):
            words[rng.randrange(120)] = f"x{i}"
        texts.append((i, " ".join(words)))
    df = spark.createDataFrame(texts, "doc_id long, text string").repartition(4)
    assert rows(jaccard_join.jaccard_components(df)) == brute_components(texts, 4, Fraction(85, 100))


def test_jaccard_keep_one(docs, no_docs):
    out = jaccard_join.keep_one(docs)
    assert out.columns == docs.columns
    want = {i for i, (_, c) in brute_components([(r[0], r[1]) for r in made_documents()], 5, Fraction(8, 10)).items() if i == c}
    assert {r["doc_id"] for r in out.collect()} == want
    assert jaccard_join.jaccard_components(no_docs).count() == 0


def test_prefixes_are_sound():
    t = Fraction(85, 100)
    for a in range(1, 60):
        for b in range(1, 60):
            if min(a, b) * t.denominator >= t.numerator * max(a, b):
                o = jaccard_join.overlap(a, b, t)
                assert jaccard_join.prefix(a, t) >= a - o + 1 and jaccard_join.prefix(b, t) >= b - o + 1


def test_components(spark):
    edges = [(i, i + 1) for i in range(60)] + [(100, 200), (200, 150), (7, 7), (None, 3)]
    got = rows(components(spark.createDataFrame(edges, "u long, v long")))
    assert got == {**{i: (0,) for i in range(61)}, 100: (100,), 150: (100,), 200: (100,)}
    found, more = components(spark.createDataFrame([(1, 2), (3, 4), (8, 9)], "u long, v long")), spark.createDataFrame([(2, 3), (4, 6), (6, 5)], "u long, v long")
    assert rows(extend(found, more)) == {**{i: (1,) for i in range(1, 7)}, 8: (8,), 9: (8,)}
    assert rows(extend(found, more.limit(0))) == rows(found)
    assert rows(neighbourhoods(more)) == {2: (2,), 3: (2,), 4: (4,), 5: (5,), 6: (4,)}


# Licences -------------------------------------------------------------------------------------------


def test_licences_inherit_from_nearest_folder(spark):
    files = [
        (1, "a", None, "text\nReleased under the MIT License.\nmore"),
        (2, "a/b", None, "nothing"),
        (3, "a/c", True, "x. Licensed under the Apache License, Version 2.0."),
        (4, "a/c/d", None, None),
        (5, "z", None, "a license of nothing we know at all about these many words"),
        (6, "", None, ""),
        (7, "a/c", False, "Licensed under CC BY-NC 4.0."),
        (8, "a/c", None, "y"),
    ]
    df = spark.createDataFrame(files, "id long, folder string, is_licence_file boolean, text string").withColumn("cosine", F.lit("clash"))
    got = {k: (v[1], v[2]) for k, v in rows(license_scan.scan(df)).items()}
    assert got == {1: ("MIT", "header"), 2: ("MIT", "inherited"), 3: ("Apache-2.0", "header"), 4: ("Apache-2.0", "inherited"), 5: (None, None), 6: (None, None), 7: ("CC-BY-NC-4.0", "header"), 8: ("Apache-2.0", "inherited")}
    assert license_scan.scan(df.limit(0)).count() == 0


# Mixing ---------------------------------------------------------------------------------------------


def brute_targets(sizes, weights=(5, 2, 1)):
    names = sorted((s for s in sizes if s is not None)) + ([None] if None in sizes else [])
    weight = {s: weights[k % 3] for k, s in enumerate(names)}
    budget, full = 1.5 * sum(sizes.values()), set()
    while True:
        rest = budget - sum(2 * sizes[s] for s in full)
        open_ = sum(weight[s] for s in names if s not in full)
        share = {s: 2 * sizes[s] if s in full else rest * weight[s] / open_ for s in names}
        over = {s for s in names if s not in full and share[s] > 2 * sizes[s] + 1e-9}
        if not over:
            return share
        full |= over


def test_mix_meets_targets(docs, no_docs):
    size = {r[0]: len(re.findall(r"[^\x20\x09-\x0D]+", r[1] or "")) for r in made_documents()}
    source = {r[0]: r[3] for r in made_documents()}
    sums = Counter()
    for i, s in source.items():
        sums[s] += size[i]
    want, taken = brute_targets(dict(sums)), Counter()
    for r in source_mix.mix(docs).collect():
        i = r["doc_id"]
        assert r["size"] == size[i] and r["source_size"] == sums[source[i]]
        assert r["target"] == pytest.approx(want[source[i]], abs=1e-6)
        assert 0 <= r["taken"] <= 2 * size[i] and r["taken"] == r["copies"] * size[i] + r["part"]
        taken[source[i]] += r["taken"]
    for s, n in taken.items():
        assert abs(n - want[s]) <= 1
    assert sorted(map(tuple, source_mix.mix(docs).collect())) == sorted(map(tuple, source_mix.mix(docs.repartition(3)).collect()))
    assert source_mix.mix(no_docs).count() == 0


def test_newton_reaches_the_dual_optimum(spark):
    df = spark.createDataFrame([("a", 100, 1.0), ("b", 100, 199.0), ("c", 7, 7.0), ("d", 0, 0.0), ("e", 5, 0.0)], "source string, source_size long, target double")
    got = {k: v[-1] for k, v in rows(source_mix.rates(df)).items()}
    assert got == pytest.approx({"a": 0.01, "b": 1.99, "c": 1.0, "d": 0.0, "e": 0.0})


# HTML -----------------------------------------------------------------------------------------------


@pytest.mark.parametrize(
    "page,want",
    [
        ("<article><header><h1>T</h1></header><p>x &amp; y&nbsp;z &lt;b&gt;</p><aside>no</aside><p><b>one<br>two<p>three</article><footer>f</footer>", ["T", "x & y z <b>", "one two", "three"]),
        ("<nav>m<div>p</nav><div class='ad'>buy</div><p>keep</p><div id=comments><p>c</p></div><script>if(a<b){'</p>'}</script>", ["keep"]),
        ("<ul><li>x<li>y</ul>z <form>f</form>", ["x", "y", "z"]),
        ("a < b", ["a < b"]),
        ("<p hidden>no</p><p style='display: none'>no</p><p>yes</p><!-- <p>no</p> -->", ["yes"]),
        ("<script>never closed <p>x</p>", []),
        ("</div></p>text<p", ["text<p"]),
        ("", []),
        (None, []),
    ],
)
def test_blocks(page, want):
    assert [t for t, _ in html_text.blocks(page)] == want


def test_common_subsequence():
    rng = np.random.default_rng(2)
    for _ in range(200):
        a, b = rng.integers(0, 4, rng.integers(0, 14)), rng.integers(0, 4, rng.integers(0, 14))
        best = np.zeros((len(a) + 1, len(b) + 1), int)
        for i in range(len(a)):
            for j in range(len(b)):
                best[i + 1, j + 1] = best[i, j] + 1 if a[i] == b[j] else max(best[i, j + 1], best[i + 1, j])
        mask = html_text.common(a, b)
        assert mask.sum() == best[-1, -1]
        it = iter(b.tolist())
        assert all(x in it for x in a[mask].tolist())


def test_template_lines_go_where_no_article_is_declared(spark):
    page = lambda body: f"<div>Site name</div><div>{body}</div><div>All rights</div>"
    given = [(1, "http://h/a/1", page("first")), (2, "http://h/a/2", page("second")), (3, "http://h/b/9", page("third")), (4, "http://h/a/1", "<article><p>kept</p></article><p>not</p>"), (5, None, "<p>alone</p>"), (6, "http://other/x", None)]
    df = spark.createDataFrame(given, "page_id long, url string, html string").withColumn("lines", F.lit(1)).withColumn("text", F.lit("clash"))
    got = {k: v[1] for k, v in rows(html_text.extract(df)).items()}
    assert got[2] == "second" and got[4] == "kept" and got[5] == "alone" and got[6] == ""
    assert html_text.extract(df.limit(0)).count() == 0


def test_main_text_is_found(spark, small):
    got = html_text.query(spark, small).toPandas()
    pages = pd.read_parquet(f"{small}/pages.parquet")
    for page, text, n in zip(pages.sort_values("page_id").html, got.sort_values("page_id").text, got.sort_values("page_id").n_chars):
        inner = re.search(r"<article>(.*?)</article>", page, re.S)[1]
        words = entities.unescape(re.sub(r"<[^>]+>", " ", inner)).split()
        assert text.split() == words and n == len(text)


# Quality --------------------------------------------------------------------------------------------


def test_quality_is_learnt(spark, small):
    got = rule_ensemble.query(spark, "/root/testdata/sf0.01").toPandas()
    labels = pd.read_parquet("/root/testdata/sf0.01/labels.parquet")
    assert [zlib.crc32(str(i).encode()) % 4 == 2 for i in got.doc_id] == got.held_out.tolist()
    held = got[got.held_out].merge(labels, on="doc_id")
    assert ((held.predicted == 1) == (held.quality == 1)).mean() >= 0.93
    assert got.score.between(0, 1).all() and ((got.score >= 0.7) == (got.predicted == 1)).all()


def test_quality_edge_cases(spark, docs, no_docs):
    none = spark.createDataFrame([], "doc_id long, quality int")
    assert {r["score"] for r in rule_ensemble.score(docs, none).collect()} == {0.5}
    few = spark.createDataFrame([(0, 1), (0, None), (3, 1), (None, 0), (999, 0)], "doc_id long, quality int")
    assert rule_ensemble.score(docs, few).count() == docs.count()
    assert rule_ensemble.score(no_docs, few).count() == 0
    assert rule_ensemble.keep_good(docs, none).columns == docs.columns


def test_statistics_do_not_depend_on_the_piece():
    texts = [t or "" for _, t, *_ in made_documents()]
    import pyarrow as pa

    whole = rule_ensemble.statistics(*octets.buffer(pa.array(texts)))
    each = np.concatenate([rule_ensemble.statistics(*octets.buffer(pa.array([t]))) for t in texts])
    assert np.allclose(whole, each) and np.isfinite(whole).all()


# Decontamination ------------------------------------------------------------------------------------


def test_leaks_are_found(spark, no_docs):
    rng = random.Random(4)
    items = [(i, " ".join(rng.choices(WORDS, k=30))) for i in range(12)] + [(50, None), (51, ""), (52, "w1 w2"), (3, "again " * 4)]
    clean = [" ".join(f"c{rng.randrange(500)}" for _ in range(80)) for _ in range(20)]
    texts, leaked = [], set()
    for i, c in enumerate(clean):
        words = c.split()
        if i % 2:
            part = items[i % 12][1].upper().replace(" ", ", ").split()
            part = part[5:25] if i % 4 == 1 else part
            if i % 3 == 0:
                part[4::5] = ["zzz"] * len(part[4::5])
            words[30:30] = part
            leaked.add(i)
        texts.append((i, " ".join(words)))
    texts += [(100, None), (101, ""), (102, "w1")]
    df = spark.createDataFrame(texts, "doc_id long, text string").withColumn("best_item", F.lit("clash"))
    bench = spark.createDataFrame(items, "item_id long, text string")
    for block in (1_000_000, 40):
        got = rows(decontaminate.scan(df, bench, block=block))
        assert {i for i, v in got.items() if v[3]} == leaked and len(got) == len(texts)
        assert all(got[i][1] == i % 12 for i in leaked)
    out = decontaminate.clean(df, bench)
    assert out.columns == df.columns and {r["doc_id"] for r in out.collect()} == {i for i, _ in texts} - leaked
    assert decontaminate.scan(df, bench.limit(0)).where("contaminated").count() == 0
    assert decontaminate.scan(no_docs, bench).count() == 0


def _longest(a, b):
    """Longest stretch of two aligned texts with three quarters agreement, from all stretches."""
    same = [x == y for x, y in zip(a, b)]
    return max((j - i for i in range(len(same)) for j in range(i + 1, len(same) + 1) if 4 * sum(same[i:j]) >= 3 * (j - i)), default=0)


def test_overlaps_count_wherever_the_substitutions_stand(spark):
    item = {n: [f"t{n}x{k}" for k in range(n)] for n in (8, 10, 11, 12, 24)}
    held = []
    for n, words in item.items():
        held += [(n, [*words[:k], "zzz", *words[k + 1 :]]) for k in range(n)]  # one substitution
        held += [(n, ["zzz" if (k + s) % 4 == 0 else w for k, w in enumerate(words)]) for s in range(4)]  # every fourth
        held += [(n, ["zzz" if (k + s) % 3 == 0 else w for k, w in enumerate(words)]) for s in range(3)]  # too many
    docs = [(d, " ".join([*(f"a{d}x{k}" for k in range(5)), *words, *(f"b{d}x{k}" for k in range(d % 3))])) for d, (_, words) in enumerate(held)]
    got = rows(decontaminate.scan(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([(n, " ".join(w)) for n, w in item.items()], "item_id long, text string")))
    hit = {d for d, (_, words) in enumerate(held) if any(all(words[o + j] != "zzz" for j, m in enumerate(mask) if m == "1") for mask in decontaminate.MASKS for o in range(len(words) - len(mask) + 1))}
    want = {d: _longest(words, item[n]) for d, (n, words) in enumerate(held)}
    for d, (n, words) in enumerate(held):
        found = d in hit and want[d] >= min(n, decontaminate.LEAST)
        assert got[d] == ((1, n, want[d], True) if found else (0, None, 0, False)), (n, words)
    assert all(got[d][3] for d, (n, words) in enumerate(held) if n >= 10 and words.count("zzz") == 1)
    assert sum(got[d][3] for d, (n, words) in enumerate(held) if n == 24 and words.count("zzz") == 6) == 4


def test_overlap_stays_inside_document_and_item(spark):
    words = [f"t{k}" for k in range(20)]
    docs = [(1, " ".join(words[:7])), (2, " ".join(words[13:])), (3, " ".join(words[:10]))]
    got = rows(decontaminate.scan(spark.createDataFrame(docs, "doc_id long, text string"), spark.createDataFrame([(5, " ".join(words))], "item_id long, text string")))
    assert [got[d][2] for d in (1, 2, 3)] == [0, 0, 10]


def test_overlaps_equal_brute_force_on_random_agreement():
    rng = np.random.default_rng(3)
    sizes = rng.integers(1, 30, 300)
    first = np.concatenate(([0], np.cumsum(sizes)))
    known = {"first": first, "tokens": rng.integers(0, 2, first[-1]).astype(np.uint64)}
    tokens, begin, end = np.zeros(400, np.uint64), np.arange(0, 400, 20), np.arange(20, 420, 20)
    row, shift = rng.integers(0, 20, 300), rng.integers(-10, 15, 300)
    got = decontaminate._overlaps(tokens, begin, end, known, row, np.arange(300), begin[row] + shift, 3)
    for k in range(300):
        mine = known["tokens"][first[k] : first[k + 1]]
        inside = [q for q in range(sizes[k]) if 0 <= shift[k] + q < 20]
        assert got[k] == _longest(mine[inside], np.zeros(len(inside))), k


# URLs -----------------------------------------------------------------------------------------------


def test_urls(spark):
    trie = url_filter.UrlTrie([("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.net", "/en/x"), ("allow", "a.b.org", "")])
    judge = lambda u: trie.match(*url_filter.split_url(u))
    assert judge("http://www.EXAMPLE.net/en/1?x#y") == ("example.net/en/", "allow")
    assert judge("http://example.net/en/xyz") == ("example.net/en/x", "block")
    assert judge("http://example.net/en") == ("net/", "block")
    assert judge("http://notexample.net/en/") == ("net/", "block")
    assert judge("http://example.net?x") is None and judge(None) is None and judge("no scheme") is None
    assert judge("x://deep.a.b.org") == ("a.b.org", "allow")
    with pytest.raises(ValueError):
        url_filter.UrlTrie(limit=1)
    df = spark.createDataFrame([(1, None), (2, ""), (3, "http://q.net/"), (3, "http://q.net/")], "page_id long, url string").withColumn("rule", F.lit(0))
    got = sorted(map(tuple, url_filter.judge(df).collect()))
    assert got == [(1, "", "", None, "allow"), (2, "", "", None, "allow"), (3, "q.net", "/", "net/", "block"), (3, "q.net", "/", "net/", "block")]


# Registered queries ---------------------------------------------------------------------------------


@pytest.mark.parametrize("name", sorted(registry.oracle_sql()))
def test_against_sql(spark, small, name):
    con = duckdb.connect()
    for p in glob.glob(f"{small}/*.parquet"):
        con.execute(f"create view {os.path.basename(p)[:-8]} as select * from '{p}'")
    got, want = registry.queries()[name](spark, small).toPandas(), con.execute(registry.oracle_sql()[name]).fetch_df()
    assert sorted(got.columns) == sorted(want.columns) and canonical(got) == canonical(want)


def test_native_plans_run_no_python(spark, small):
    for name in ("op5_license_scan", "op6_source_mix"):
        plan = registry.queries()[name](spark, small)._jdf.queryExecution().toString()
        assert not re.search("Python|Pandas|Arrow", plan)
