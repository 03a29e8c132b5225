"""Swap scores in nested corpora need no flow of them and equal those made from it."""

import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from adjwalk.operators import blocks, experiments, nested, truth
from adjwalk.plans.mix import SWAP_BETA
from adjwalk.sources import io
from adjwalk.workloads import measures

ALL = (0, *experiments.STEPS)


@pytest.fixture(scope="module")
def seqs(spark):
    rows = [(0, "a b c a b d a c"), (1, "x a y x b y x a y a b"), (1, "b c x a"), (5, "x a y c x b y d a"), (9, "d d a x b y"), (None, "a b x a y"), (20, "c b a c x y a a"), (13, "q"), (17, "y a x b a x"), (0, "x a y x c y a")]
    return spark.createDataFrame([(s, str(i), 0, (t + " ") * 3) for i, (s, t) in enumerate(rows)], "step int, doc_id string, sid int, t string").select("step", "doc_id", "sid", F.split(F.trim("t"), " ").alias("units"))


@pytest.fixture(scope="module")
def base(spark):
    return spark.createDataFrame([("a", 9), ("b", 9)], "unit string, n_occ long")


def rows_of(df):
    return {(r["corpus"], r["target"], r["associate"]): r["score"] for r in df.collect()}


def whole(seqs, base, norm, pairs=None):
    f = experiments.grown(measures.varied(seqs, base, 3), (1, 2))
    return rows_of(experiments.swap_scores(f, base.select(F.concat("unit", F.lit("~0")).alias("unit")), SWAP_BETA, norm, pairs))


def planted(seqs, base):
    return measures.planting(seqs, measures.nested_masses(seqs), base, 3)


@pytest.mark.parametrize("norm", [0, 1])
def test_nested_scores_are_those_of_grown_flows(seqs, base, norm):
    wanted = base.select(F.concat("unit", F.lit("~0")).alias("unit"))
    got, want = rows_of(nested.top(*planted(seqs, base), wanted, (1, 2), ALL, SWAP_BETA, norm, k=1000)), whole(seqs, base, norm)
    assert len({k[0] for k in want}) == 7 and got == {k: pytest.approx(v, rel=1e-9) for k, v in want.items()}


def test_nested_scores_of_pairs(spark, seqs, base):
    pairs = spark.createDataFrame([("a~0", "a~1"), ("a~0", "c"), ("b~0", "x"), ("b~0", "unknown"), ("b~0", "b~0")], "i string, j string")
    got, want = rows_of(nested.of_pairs(*planted(seqs, base), pairs, (1, 2), ALL)), whole(seqs, base, 1, pairs)
    assert len(want) > 7 and got == {k: pytest.approx(v, rel=1e-9) for k, v in want.items()}


def test_masses_and_corpora(seqs):
    got = {r["unit"]: r for r in nested.masses(seqs, (1, 2), (0, 20)).collect()}
    units = [(r["step"], u) for r in seqs.collect() for u in r["units"]]
    assert got["a"]["n_occ"] == sum(s != 0 and u == "a" for s, u in units)
    assert got["q"]["out_w"] == [[0, 2], [0, 1]] and got["q"]["in_w"] == [[0, 2], [0, 1]]
    vocab = nested.masses(seqs.where("step is null or step in (0, 13)"), (1,), ALL)
    assert {r[0] for r in nested.paired(vocab, ALL).collect()} == {0, 13, 17, 20}


@pytest.mark.parametrize("most", [0, 50_000])
def test_blocks_cut_batches_anywhere_and_keep_the_best(monkeypatch, most):
    monkeypatch.setattr(blocks, "MOST", most)
    names = ["b", "a", "c", "s", "d"]  # in order of a hash, 7 shared by two
    rows = [(7, n, k) for k in (0, 1, -1, -2) for n in names[:2]] + [(8 + i, n, k) for i, n in enumerate(names[2:]) for k in (-1, 0, 1, -2)]
    weight = {"a": 2, "b": 2, "c": 5, "s": 9, "d": 1}
    table = pa.table({"id": [k for _, _, k in rows], "node": [n for _, n, _ in rows], "w0": [weight[n] if k >= 0 else 10 for _, n, k in rows], "h": [h for h, _, _ in rows]})
    starts = [(0, 1, True, "s", 0.5), (1, 1, False, "s", 0.25)]
    found = []
    for size in (1, 3, 100):
        best = blocks.Shares(starts, ["s"], {"s": ([[4]], [[5]])}, (1,), (20,), {1: 1.0}, 1, 3).best(iter(table.to_batches(size)))
        found.append([(r["target"], r["associate"], round(r["score"], 9)) for b in best for r in b.to_pylist()])
    score = lambda w: round((0.5 * w * 0.25 * w) ** 2 / (100 * 20), 9)
    assert found[0] == found[1] == found[2] == [("s", "s", score(9)), ("s", "c", score(5)), ("s", "a", score(2))]


@pytest.mark.parametrize("name", ["growth_para", "growth_toefl"])
def test_growth_stores_no_flow_of_the_corpora(spark, small, monkeypatch, name):
    made = []
    keep = lambda df, purpose: (made.append(purpose), io.stored(df, purpose))[1]
    for module in (measures, nested):
        monkeypatch.setattr(module, "stored", keep)
    getattr(measures, name)(spark, small)
    assert "masses" in made and "flows" not in made
