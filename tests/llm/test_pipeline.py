"""The pipeline stage by stage against brute force."""

import re
from fractions import Fraction

import corpus_pipeline
from adjwalk.llm import jaccard_join

from tests.llm.test_operators import brute_components, brute_repeats, brute_targets


def test_stages(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    columns, kept = docs.columns, {}
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, docs, small)
        if name != corpus_pipeline.STAGES[-1][0]:
            assert out.columns == columns
        before = {r["doc_id"]: r.asDict() for r in docs.collect()}
        after = {r["doc_id"]: r.asDict() for r in out.collect()}
        assert set(after) <= set(before)
        kept[name] = (before, after)
        docs = spark.createDataFrame(list(out.select(*columns).collect()), docs.schema)
    before, after = kept["n-gram Jaccard join"]
    want = brute_components([(i, r["text"]) for i, r in before.items()], 5, Fraction(8, 10))
    assert set(after) == {i for i, (_, c) in want.items() if i == c}
    before, after = kept["suffix-array dedup"]
    repeats = brute_repeats([(i, r["text"]) for i, r in before.items()], 100)
    for i, (n, removed, _, _) in repeats.items():
        if not removed:
            assert after[i]["text"] == before[i]["text"]
        elif i in after:
            assert n - removed - 8 <= len(after[i]["text"].encode()) <= n - removed and after[i]["n_chars"] == len(after[i]["text"])
    before, after = kept["benchmark decontamination"]
    bench = [re.findall(r"[^\W_]+", r["text"].lower()) for r in spark.read.parquet(f"{small}/benchmark.parquet").collect()]
    grams = {tuple(w[k : k + 10]) for w in bench for k in range(len(w) - 9)}
    for i, r in before.items():
        w = re.findall(r"[^\W_]+", r["text"].lower())
        if any(tuple(w[k : k + 10]) in grams for k in range(len(w) - 9)):
            assert i not in after
    before, after = kept["mixing sources to target weights"]
    sums = {}
    for r in before.values():
        sums[r["source"]] = sums.get(r["source"], 0) + len(r["text"].split())
    want, taken = brute_targets(sums), {}
    for r in after.values():
        taken[r["source"]] = taken.get(r["source"], 0) + r["taken"]
    assert set(after) == set(before) and all(abs(taken[s] - want[s]) <= 1 for s in want)


def test_run_gives_the_last_stage(spark, small):
    out = corpus_pipeline.run(spark, small)
    assert {"doc_id", "text", "taken", "copies", "target"} <= set(out.columns) and out.count() > 0


def test_boundary_minimises_cost():
    t = Fraction(85, 100)
    assert jaccard_join.boundary({10: 100, 60: 100}, 0, 1.0, t) < jaccard_join.boundary({10: 100, 60: 100}, 0, 100.0, t)
