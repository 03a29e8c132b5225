"""Scores of few seeds need no flow of the whole graph and equal those made from it."""

import time

import pytest
from pyspark.sql import functions as F

from adjwalk.operators import follow, graph, near, swap, transition
from adjwalk.sources import io
from adjwalk.workloads import common, measures, relational, scores


@pytest.fixture(scope="module")
def seqs(spark):
    rows = ["a b c a b d a", "b a c d", "c", "d a b a", "e a b", "a a a b c", "f"]
    return spark.createDataFrame([(i, t.split()) for i, t in enumerate(rows)], "doc_id long, units array<string>")


@pytest.fixture(scope="module")
def seeds(spark):
    return spark.createDataFrame([("a",), ("c",), ("f",), ("unknown",)], "unit string")


def rows_of(df):
    key = [c for c, kind in df.dtypes if kind != "double"]
    value = [c for c, kind in df.dtypes if kind == "double"]
    return {tuple(r[c] for c in key): tuple(r[c] for c in value) for r in df.collect()}


def near_to(want):
    return {k: pytest.approx(v, rel=1e-9) for k, v in want.items()}


def test_masses_are_those_of_the_edges(seqs):
    got = {r["unit"]: (r["n_occ"], r["out_w"], r["in_w"]) for r in near.masses(seqs, (1, 3)).collect()}
    assert got["a"][0] == 10 and got["f"] == (1, [0, 0], [0, 0])
    edges = graph.build(seqs, (1, 3))
    for end, place in (("src", 1), ("dst", 2)):
        for r in edges.groupBy("gap", end).agg(F.sum("w").alias("w")).collect():
            assert got[r[end]][place][{1: 0, 3: 1}[r["gap"]]] == r["w"]


@pytest.mark.parametrize("direction", ["forward", "backward"])
@pytest.mark.parametrize("alpha", [{1: 1.0}, {2: 1.0}, {1: 0.7, 2: 0.3}])
def test_follow_equals_that_of_the_whole_graph(seqs, seeds, direction, alpha):
    f = transition.flow(graph.build(seqs, (1, 2)))
    vocab, beta = near.masses(seqs, (1, 2)), {1: 0.8, 2: 0.2}
    want = rows_of(follow.score(f, seeds, alpha, beta, direction))
    assert want and rows_of(near.follow(seqs, vocab, seeds, (1, 2), alpha, beta, direction)) == near_to(want)


def test_swap_equals_that_of_the_whole_graph(seqs, seeds):
    f = transition.flow(graph.build(seqs, (1, 2)))
    want = rows_of(swap.circle_1(f, seeds))
    assert want and rows_of(near.circle(seqs, near.masses(seqs, (1, 2)), seeds, (1, 2))) == near_to(want)


def test_long_walks_are_refused(seqs, seeds):
    with pytest.raises(ValueError):
        near.walks(seqs, near.masses(seqs, (1,)), seeds, (1,), (3,))


@pytest.mark.parametrize("name", ["follow_score", "follow_roundtrip_1", "ablate_length", "base_one_way", "follow_distant", "swap_top10", "swap_normalized", "base_stop_filtered", "para_all_languages"])
def test_no_flow_of_the_whole_graph_is_stored(spark, small, monkeypatch, name):
    made = []
    keep = lambda df, purpose: (made.append(purpose), io.stored(df, purpose))[1]
    for module in (common, scores, near):
        monkeypatch.setattr(module, "stored", keep)
    getattr(scores, name)(spark, small)
    assert "masses" in made and "flows" not in made


def test_pairs_are_compiled(spark, small):
    plan = graph.pairs(common.sentences(spark, small), (1, 2))._jdf.queryExecution().toString()
    assert "lambdafunction" not in plan and "Generate" in plan


def test_planted_ranking_stores_no_flow(spark, small, monkeypatch):
    made = []
    keep = lambda df, purpose: (made.append(purpose), io.stored(df, purpose))[1]
    for module in (measures, near):
        monkeypatch.setattr(module, "stored", keep)
    measures.planted_ranking(spark, small)
    assert "masses" in made and "flows" not in made


def test_second_steps_join_no_masses_and_leave_no_first_step_out(spark, seqs):
    wanted = spark.createDataFrame([(u,) for u in "abcde"], "unit string")
    vocab = near.masses(seqs, (1, 2, 3))
    for direction in ("forward", "backward"):
        found = near.follow(seqs, vocab, wanted, (1, 2, 3), direction=direction)
        assert "SortMergeJoin" not in found._jdf.queryExecution().executedPlan().toString()
        want = follow.score(transition.flow(graph.build(seqs, (1, 2, 3))), wanted, direction=direction)
        assert rows_of(found) == near_to(rows_of(want))


def test_more_seeds_than_one_pass_takes(spark, seqs, monkeypatch):
    monkeypatch.setattr(near, "SUMS", 8)
    wanted = spark.createDataFrame([(u,) for u in "abcde"], "unit string")
    found = near.follow(seqs, near.masses(seqs, (1, 2)), wanted, (1, 2), beta={1: 0.8, 2: 0.2})
    want = follow.score(transition.flow(graph.build(seqs, (1, 2))), wanted, beta={1: 0.8, 2: 0.2})
    assert rows_of(found) == near_to(rows_of(want))


def test_sql_swap_stores_no_flow(spark, small, monkeypatch):
    made = []
    keep = lambda df, purpose: (made.append(purpose), io.stored(df, purpose))[1]
    for module in (common, near):
        monkeypatch.setattr(module, "stored", keep)
    found = relational.sql_swap_text(spark, small)
    assert "masses" in made and "documents.parquet" not in "".join(found.inputFiles())


def test_pieces_are_read_into_units_once(spark, small):
    plan = common.sentences(spark, small).select("units")._jdf.queryExecution().executedPlan().toString()
    assert plan.count("regexp_extract_all") == 1


@pytest.mark.parametrize("most", [2, 4])
@pytest.mark.parametrize("busy", [1, 1 << 18])
def test_capped_flows_are_those_of_the_whole_graph(seqs, monkeypatch, most, busy):
    monkeypatch.setattr(near, "BUSY", busy)
    f = transition.flow(graph.build(seqs, (1, 2)))
    few = lambda end: f.groupBy("gap", end).agg(F.count(F.lit(1)).alias("n")).where(F.col("n") <= most).drop("n")
    want = rows_of(f.join(few("src"), ["gap", "src"], "left_semi").join(few("dst"), ["gap", "dst"], "left_semi").select(f.columns))
    assert want and rows_of(near.capped(seqs, (1, 2), most)) == near_to(want)


def test_capped_counts_neighbours_of_frequent_units(spark):
    rows = ["x y " * 30, "p q", "p q", *[f"m v{i}" for i in range(12)], *[f"n w{i % 3}" for i in range(40)]]
    found = near.capped(spark.createDataFrame([(t.split(),) for t in rows], "units array<string>"), (1,), 8)
    assert {(r["src"], r["dst"], r["w"]) for r in found.collect()} == {("x", "y", 30), ("y", "x", 29), ("p", "q", 2), ("n", "w0", 14), ("n", "w1", 13), ("n", "w2", 13)}


def test_capped_swap_stores_no_flow_of_the_whole_graph(spark, small, monkeypatch):
    made = []
    keep = lambda df, purpose: (made.append(purpose), io.stored(df, purpose))[1]
    for module in (scores, near):
        monkeypatch.setattr(module, "stored", keep)
    scores.swap_all_capped(spark, small)
    assert made == ["sequences", "sides", "capped"]


def test_scores_with_totals_deal_the_places_once(spark, seqs, seeds):
    vocab = near.masses(seqs, (1, 2))
    plan = near.follow(seqs, vocab, seeds, (1, 2), {1: 0.7, 2: 0.3}, {1: 0.8, 2: 0.2})._jdf.queryExecution().executedPlan().toString()
    assert "posexplode" not in plan and "Exchange hashpartitioning(node" not in plan


def test_stored_tables_leave_no_exchange_behind(spark):
    manager = spark._jvm.org.apache.spark.SparkEnv.get().blockManager().diskBlockManager()
    held = lambda: manager.getAllFiles().size()
    io.stored(spark.range(5), "warm")
    before = held()
    io.stored(spark.range(1000).groupBy((F.col("id") % 7).alias("k")).count(), "counts")
    until = time.time() + 20
    while held() > before and time.time() < until:
        time.sleep(0.2)
    assert held() <= before
