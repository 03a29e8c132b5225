"""Rows are judged by their own text whatever their id; pages by the page nearest by url."""

from collections import Counter

import numpy as np
from pyspark.sql import functions as F

from adjwalk.llm import decontaminate, html_text, jaccard_join, octets, rule_ensemble
from adjwalk.llm.tables import sieve

from tests.llm.test_null_ids import WORDS, texts


def test_sieve_lets_every_key_through(spark):
    rows = spark.range(5000).select("id", F.when(F.col("id") % 7 > 0, F.col("id")).alias("key"))
    keys = rows.where("id % 3 = 0").select("key")
    found = sieve(rows, keys, "key")
    assert found.where("id % 3 = 0 and not __maybe").count() == 0 and found.where("not __maybe").count() > 2500
    assert sieve(rows, keys.limit(0), "key").where("__maybe").count() == 0


def test_repeated_rows_and_ids(spark):
    a, near, b = " ".join(WORDS[:40]), " ".join([*WORDS[:39], "other"]), " ".join(WORDS[40:])
    docs = spark.createDataFrame([(3, a), (3, a), (3, near), (3, b), (4, b), (4, None), (4, None)], "doc_id long, text string")
    kept = texts(jaccard_join.keep_one(docs))
    assert kept - Counter([(3, a), (3, near)]) == Counter([(3, b), (4, None), (4, None)]) and sum(kept.values()) == 4
    bench = spark.createDataFrame([(1, " ".join(WORDS[:20]))], "item_id long, text string")
    assert texts(decontaminate.clean(docs, bench)) == Counter([(3, b), (4, b), (4, None), (4, None)])


def test_clean_over_many_blocks_and_extra_columns(spark):
    docs = spark.createDataFrame([(k, " ".join(WORDS[k : k + 14]), "x") for k in range(0, 40, 10)], "doc_id long, text string, n_items string")
    bench = spark.createDataFrame([(k, " ".join(WORDS[k : k + 12])) for k in (0, 20)], "item_id long, text string")
    kept = decontaminate.clean(docs, bench, block=5)
    assert kept.columns == docs.columns and sorted(r[0] for r in kept.collect()) == [10, 30]


def test_compiled_rules_equal_numpy(spark):
    rng = np.random.default_rng(8)
    x = rng.normal(size=(300, len(rule_ensemble.STATISTICS)))
    y = (x[:, 2] + (x[:, 5] > 0) * x[:, 7] > 0).astype(float)
    constant, rules = rule_ensemble.fit(x, y)
    assert rules
    fires = np.array([[all((row[f] > limit) if above else (row[f] <= limit) for f, limit, above in rule) for rule, _ in rules] for row in x])
    want = 1 / (1 + np.exp(-(constant + fires @ np.array([w for _, w in rules]))))
    df = spark.createDataFrame([(k, *map(float, row)) for k, row in enumerate(x)], ["k", *rule_ensemble.STATISTICS])
    got = [r["s"] for r in df.select("k", rule_ensemble.compile_rules(constant, rules).alias("s")).orderBy("k").collect()]
    assert np.allclose(got, want, atol=1e-12)


def test_partners_are_the_nearest_pages_that_differ(spark):
    paths = ["/a/1", "/a/2", "/a/2", "/a/30", "/b/1", "/b/22", "/c", "/z/1"]
    pages = [(k, "h", p, [10, 20, 20, 30, 40, 50, 60, 70][k]) for k, p in enumerate(paths)] + [(8, "other", "/a/1", 80), (9, "copies", "/x", 90), (10, "copies", "/y", 90)]
    df = spark.createDataFrame(pages, "row long, host string, path string, same long")
    got = {}
    for r in html_text.partners(df).collect():
        got.setdefault(r["row"], set()).add((r["partner"], r["share"]))
    shared = lambda a, b: html_text._shared(pages[a][2], pages[b][2])
    for k, host, _, same in pages:
        others = [j for j, h, _, s in pages if h == host and s != same]
        near = ([j for j in others if j < k][-1:]) + ([j for j in others if j > k][:1])
        assert got.get(k, set()) == {(j, shared(k, j)) for j in near}


def test_a_teaser_card_does_not_displace_the_text(spark):
    body = "".join(f"<div>paragraph {{}} number {k} of the text</div>" for k in range(9))
    page = lambda n: f"<div>Site name</div>{body.format(*[n] * 9)}<article>read this too {n}</article><div>All rights</div>"
    df = spark.createDataFrame([(k, f"http://h/a/{k}", page(k)) for k in range(4)], "page_id long, url string, html string")
    got = {r["page_id"]: r for r in html_text.extract(df).collect()}
    assert all("Site name" not in r["text"] and "All rights" not in r["text"] and r["text"].count("paragraph") == 9 and r["n_shared"] == 2 and r["partner_id"] is not None for r in got.values())


def test_statistics_prefix_and_clashing_columns(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet").withColumn("letters", F.lit("kept")).withColumn("odd name", F.lit(1))
    labels = spark.read.parquet(f"{small}/labels.parquet")
    kept = rule_ensemble.keep_good(docs, labels)
    assert kept.columns == docs.columns and kept.where("letters <> 'kept'").count() == 0
    rated = rule_ensemble.score(docs, labels).where("predicted = 1").count()
    assert kept.count() == rated


def test_signature_counts_the_elements():
    s = octets.shingle_sets(np.frombuffer(b"a b c d e f", np.uint8), np.array([0, 11]), 4)[0]
    assert jaccard_join._signature(s) != jaccard_join._signature(s[:-1])
