"""Growing corpora count each pair once; planting is narrow; scores start from stored flows; pairs restrict joins."""

import pytest
from pyspark.sql import functions as F

from adjwalk.operators import baselines, experiments, graph, swap, transition, truth, units
from adjwalk.streaming import replay
from adjwalk.workloads import common, measures

from tests.test_plans import text


@pytest.fixture(scope="module")
def seqs(spark):
    rows = [(0, "a b c a b"), (1, "a b d"), (1, "b c"), (5, "a b c d a"), (9, "d d a"), (None, "a b"), (20, "c b a c")]
    return spark.createDataFrame([(s, t.split()) for s, t in rows], "step int, units array<string>")


def flows_of(df):
    return {(r["gap"], r["src"], r["dst"]): (r["w"], r["out_w"], r["in_w"]) for r in df.collect()}


def test_grown_flows_equal_a_rebuild_of_each_corpus(seqs):
    got = flows_of(experiments.grown(seqs, (1, 2)))
    want = {}
    for m in (0, *experiments.STEPS):
        part = seqs.where("step = 0") if m == 0 else seqs.where(F.col("step").between(1, m))
        want |= {(m * experiments.FOLD + k, a, b): x for (k, a, b), x in flows_of(transition.flow(graph.build(part, (1, 2)))).items()}
    assert got == want and len({k[0] for k in got}) == 14


def test_gaps_stay_inside_a_corpus(seqs):
    with pytest.raises(ValueError):
        experiments.grown(seqs, (1, experiments.FOLD))


def test_steps_of_sources(spark):
    df = spark.createDataFrame([(0,), (1,), (4,), (5,), (19,), (20,), (None,)], "n int")
    assert [r[0] for r in df.select(experiments.step_of(F.col("n"))).collect()] == [1, 5, 5, 9, 20, None, None]


def test_planting_needs_no_exchange_of_texts(spark, small):
    base = spark.createDataFrame([("the",), ("of",)], "unit string")
    planted = truth.variants(common.sentences(spark, small), base, 3, "doc_id", "sid")
    main = text(planted).split("Subqueries")[0]
    assert "Exchange" not in main and "Python" not in main
    names = {r[0] for r in planted.select(F.explode("units").alias("u")).where("u rlike '^the(~|$)'").distinct().collect()}
    assert names == {"the~0", "the~1", "the~2"}
    marked = truth.successors(common.sentences(spark, small), base, 2, "doc_id", "sid", before=True)
    follows = {r["dst"] for r in graph.build(marked, (1,)).where("src rlike '^of<'").select("dst").distinct().collect()}
    assert follows == {"of"}


def test_growth_tables_read_the_texts_once(spark, small):
    plan = text(measures.table3_choice(spark, small))
    assert "documents.parquet" not in plan and "conversations.parquet" not in plan


def test_pairs_are_pushed_below_the_joins(spark, small):
    f, s = common.prepared(spark, small, (1,), 5)
    wanted = s.select(F.col("unit").alias("i")).crossJoin(s.select(F.col("unit").alias("j")))
    few, many = swap.sides(f, s, wanted)[0], swap.sides(f, s)[0]
    assert text(few).count("LeftSemi") > text(many).count("LeftSemi")
    some = {(r["i"], r["j"]): r["n_right"] for r in few.collect()}
    every = {(r["i"], r["j"]): r["n_right"] for r in many.collect()}
    assert some and all(every[k] == v for k, v in some.items())


def test_factorised_pairs_equal_those_of_all(spark, small):
    f = common.event_flows(spark, small)
    types = f.select(F.col("src").alias("unit")).distinct()
    every = {(r[0], r[1]): r[2] for r in baselines.factorized(f, types, 3, rounds=2).collect()}
    wanted = types.select(F.col("unit").alias("target"), F.lit("view").alias("associate"))
    got = {(r[0], r[1]): r[2] for r in baselines.factorized(f, types, 3, rounds=2, pairs=wanted).collect()}
    assert len(every) == 25 and got == {k: pytest.approx(v, abs=1e-9) for k, v in every.items() if k[1] == "view"}


def test_stop_lists_are_short(spark, monkeypatch):
    df = spark.createDataFrame([("the cat and the dog",)], "t string")
    stop = spark.createDataFrame([("the",), ("and",), (None,)], "unit string")
    assert units.tokenize(df, "t", stop=stop).first()["units"] == ["cat", "dog"]
    monkeypatch.setattr(units, "STOP_MOST", 1)
    with pytest.raises(ValueError):
        units.tokenize(df, "t", stop=stop)


def test_light_edges_are_told(spark):
    edges = spark.createDataFrame([(1, "a", "b", 5), (1, "b", "c", 1), (2, "a", "c", 2)], "gap int, src string, dst string, w long")
    assert {(r["src"], r["dst"]) for r in graph.heavy(edges, 2).collect()} == {("a", "b"), ("a", "c")}
    assert {r["gap"]: r["dropped_mass"] for r in graph.lost(edges, 2).collect()} == {1: pytest.approx(1 / 6), 2: 0.0}


def test_batches_add_up(spark, tmp_path):
    for k, part in enumerate(("a b", "a b c", "b c")):
        spark.createDataFrame([(k, part)], "doc_id long, text string").write.parquet(f"{tmp_path}/in/p{k}")
    stream = spark.readStream.schema("doc_id long, text string").option("recursiveFileLookup", "true").option("maxFilesPerTrigger", 1).parquet(f"{tmp_path}/in")
    count = lambda b: graph.build(b.select(F.split("text", " ").alias("units")), (1,))
    got = {(r["src"], r["dst"]): r["w"] for r in replay.add_up(stream, count).collect()}
    assert got == {("a", "b"): 2, ("b", "c"): 2}
