"""Two toy corpora with exact rational scores, computed by the brute double sum (FIXTURES.md)."""

from fractions import Fraction as Q

import pytest
from pyspark.sql import functions as F

from adjwalk.operators import follow, graph, swap, transition, walk
from adjwalk.operators.units import tokenize
from adjwalk.plans.mix import GapMix, LengthMix, decaying, uniform

A = [list("abc"), list("adc"), list("abd"), list("ebc")]
B = [list("paxmq"), list("pbxnq"), list("raymq"), list("rbymz")]


def corpus(spark, seqs):
    return spark.createDataFrame([(i, s) for i, s in enumerate(seqs)], "seq_id long, units array<string>")


def flows(spark, seqs, gaps):
    return transition.flow(graph.build(corpus(spark, seqs), gaps))


def units(spark, seqs):
    return spark.createDataFrame([(u,) for u in sorted({u for s in seqs for u in s})], "unit string")


def read(df):
    return {(r["target"], r["associate"]): r["score"] for r in df.collect()}


def close(got, want):
    assert set(got) == set(want)
    for k, v in want.items():
        assert got[k] == pytest.approx(float(v), rel=1e-12), k


def test_edges(spark):
    e = {(r["gap"], r["src"] + r["dst"]): r["w"] for r in graph.build(corpus(spark, A), (1, 2, 3)).collect()}
    assert e == {(1, "ab"): 2, (1, "ad"): 1, (1, "bc"): 2, (1, "bd"): 1, (1, "dc"): 1, (1, "eb"): 1, (2, "ac"): 2, (2, "ad"): 1, (2, "ec"): 1}
    totals = {r["gap"]: r["w"] for r in graph.build(corpus(spark, B), (1, 2, 3)).groupBy("gap").agg(F.sum("w").alias("w")).collect()}
    assert totals == {1: 16, 2: 12, 3: 8}


def test_circle_one_step(spark):
    f = flows(spark, A, (1, 2))
    got = {(r["gap"], r["i"] + r["j"]): (r["trip"], r["n_left"], r["n_right"]) for r in swap.circle_1(f, None).collect()}
    want = {"bb": (Q(5929, 26244), 2, 2), "bd": (Q(8, 729), 1, 1), "db": (Q(8, 729), 1, 1), "dd": (Q(1, 81), 2, 1)}
    assert set(got) == {(1, k) for k in want}
    for k, (p, u, w) in want.items():
        assert got[1, k] == (pytest.approx(float(p), rel=1e-12), u, w)


def test_swap_published_setting(spark):
    got = read(swap.score(flows(spark, A, (1, 2)), None))
    close(got, {("b", "b"): Q(5929, 131220), ("b", "d"): Q(32, 3645), ("d", "b"): Q(32, 3645), ("d", "d"): Q(2, 405)})
    want = {"aa": Q(1, 80), "ab": Q(1, 80), "bb": Q(1, 80), "mm": Q(245, 2916), "mn": Q(4, 405), "nn": Q(1, 45), "xx": Q(1, 9), "xy": Q(1, 90), "yy": Q(4, 45)}
    close(read(swap.score(flows(spark, B, (1, 2)), None)), {k: v for p, v in want.items() for k in ((p[0], p[1]), (p[1], p[0]))})


def test_general_form_agrees_with_closed_form_and_gold(spark):
    f, s = flows(spark, B, (1,)), units(spark, B)
    two = {r["i"] + r["j"]: (r["trip"], r["n_left"], r["n_right"]) for r in swap.circle(f, s, 2).collect()}
    assert set(two) == {"xx", "yy", "xy", "yx"}
    for k in two:
        assert two[k] == (pytest.approx(float(Q(49, 729) if k in ("xx", "yy") else Q(169, 2916)), rel=1e-12), 2, 2)
    one = {(r["i"], r["j"]): (r["trip"], r["n_left"], r["n_right"]) for r in swap.circle(f, s, 1).collect()}
    closed = {(r["i"], r["j"]): (r["trip"], r["n_left"], r["n_right"]) for r in swap.circle_1(f, None).collect()}
    assert set(one) == set(closed)
    for k in one:
        assert one[k] == (pytest.approx(closed[k][0], rel=1e-12), *closed[k][1:])


def test_length_mix(spark):
    got = read(swap.score(flows(spark, B, (1,)), units(spark, B), alpha={1: 0.6, 2: 0.4}, beta={1: 1.0}))
    assert got["x", "y"] == pytest.approx(103 / 7290, rel=1e-12)
    with_zero = read(swap.score(flows(spark, B, (1,)), units(spark, B), alpha={0: 0.5, 1: 0.5}, beta={1: 1.0}))
    assert with_zero["z", "z"] == pytest.approx(0.5)


def test_round_trip(spark):
    got = {(r["gap"], r["seed"] + r["node"]): r["z"] for r in follow.masses(flows(spark, A, (1, 2)), None).collect()}
    want = {(1, "ab"): Q(14, 45), (1, "ac"): Q(77, 540), (1, "ad"): Q(5, 36), (1, "bc"): Q(59, 180), (1, "bd"): Q(7, 60), (1, "dc"): Q(7, 30), (1, "eb"): Q(7, 30), (1, "ec"): Q(2, 45), (1, "ed"): Q(1, 60), (2, "ac"): Q(14, 45), (2, "ad"): Q(7, 30), (2, "ec"): Q(7, 30)}
    close(got, want)


def test_follow_and_precede_published_setting(spark):
    f = flows(spark, A, (1, 2, 3))
    want = {"ab": Q(147, 400), "ac": Q(6333, 22400), "ad": Q(1119, 4480), "bc": Q(413, 800), "bd": Q(147, 800), "dc": Q(7, 10), "eb": Q(147, 265), "ec": Q(81, 265), "ed": Q(21, 530)}
    close(read(follow.score(f, None)), {tuple(k): v for k, v in want.items()})
    back = {"ba": Q(2, 5), "be": Q(3, 10), "ca": Q(1401, 5656), "cb": Q(1239, 4040), "cd": Q(441, 2020), "ce": Q(90, 707), "da": Q(39, 70), "db": Q(3, 10), "de": Q(3, 70)}
    close(read(follow.score(f, None, direction="backward")), {tuple(k): v for k, v in back.items()})
    g = flows(spark, B, (1, 2, 3))
    ahead, behind = read(follow.score(g, None)), read(follow.score(g, None, direction="backward"))
    for k, v in {"am": Q(143, 400), "ax": Q(49, 200), "mq": Q(2, 5), "px": Q(469, 1800), "xn": Q(63, 160), "ym": Q(21, 40), "aq": Q(1, 10)}.items():
        assert ahead[tuple(k)] == pytest.approx(float(v), rel=1e-12), k
    for k, v in {"ap": Q(7, 20), "my": Q(196, 485), "nx": Q(49, 85), "qm": Q(196, 695), "xp": Q(61, 200), "qa": Q(2, 25)}.items():
        assert behind[tuple(k)] == pytest.approx(float(v), rel=1e-12), k


def test_invariants(spark):
    f = flows(spark, B, (1, 2))
    for r in f.groupBy("gap", "src").agg(F.sum("p_fwd").alias("s")).collect() + f.groupBy("gap", "dst").agg(F.sum("p_bwd").alias("s")).collect():
        assert r["s"] == pytest.approx(1)
    raw = read(swap.score(f, None))
    assert all(raw[k] == pytest.approx(raw[k[::-1]], rel=1e-12) for k in raw)
    thrice = flows(spark, B * 3, (1, 2))
    close(read(swap.score(thrice, None)), raw)
    turned = flows(spark, [s[::-1] for s in B], (1, 2))
    ahead = read(follow.score(f, None, beta={1: 0.5, 2: 0.5}))
    close(read(follow.score(turned, None, beta={1: 0.5, 2: 0.5}, direction="backward")), ahead)
    plain = read(follow.score(f, None, beta={1: 1.0}, normalize=False))
    back = read(follow.score(f, None, beta={1: 1.0}, normalize=False, direction="backward"))
    close({k[::-1]: v for k, v in back.items()}, plain)
    sums = {}
    for (i, _), v in ahead.items():
        sums[i] = sums.get(i, 0) + v
    with_edges = {}
    for r in f.select("gap", "src").distinct().collect():
        with_edges[r["src"]] = with_edges.get(r["src"], 0) + 0.5
    close(sums, with_edges)


def test_paths_sum_to_power(spark):
    f, s = flows(spark, B, (1,)), units(spark, B)
    by_path = {(r["seed"], r["node"]): r["p"] for r in walk.paths(f, s, 3).groupBy("seed", F.element_at("path", -1).alias("node")).agg(F.sum("p").alias("p")).collect()}
    by_reach = {(r["seed"], r["node"]): r["p"] for r in walk.reach(f, s, 3, "fwd").collect()}
    by_power = {(r["seed"], r["node"]): r["p"] for r in walk.power(f, 3).collect()}
    close(by_path, by_power)
    close(by_reach, by_power)


def test_merge_and_retract(spark):
    whole = {tuple(r) for r in graph.build(corpus(spark, A + B), (1, 2)).collect()}
    merged = graph.merge(graph.build(corpus(spark, A), (1, 2)), graph.build(corpus(spark, B), (1, 2)))
    assert {tuple(r) for r in merged.select("gap", "src", "dst", "w").collect()} == whole
    rest = graph.retract(merged, graph.build(corpus(spark, B), (1, 2)))
    assert {tuple(r) for r in rest.select("gap", "src", "dst", "w").collect()} == {tuple(r) for r in graph.build(corpus(spark, A), (1, 2)).collect()}


def test_priors():
    for bad in ({}, {1: 0.5}, {1: -0.1, 2: 1.1}, {0: 1.0}):
        with pytest.raises(ValueError):
            GapMix(bad)
    with pytest.raises(ValueError):
        LengthMix({0: 1.0}, least=1)
    assert GapMix({1: 1.0, 2: 0.0}).live == [1]
    assert sum(uniform(3).values()) == pytest.approx(1) and sum(decaying(4, 0.5).values()) == pytest.approx(1)


def test_edge_cases(spark):
    odd = corpus(spark, [[], ["x"], ["a", "a"], ["a", "b"]])
    e = {(r["gap"], r["src"], r["dst"]): r["w"] for r in graph.build(odd, (1, 2, 9)).collect()}
    assert e == {(1, "a", "a"): 1, (1, "a", "b"): 1}
    f = transition.flow(graph.build(odd, (1,)))
    nobody = spark.createDataFrame([("none",)], "unit string")
    assert swap.score(f, nobody, beta={1: 1.0}).count() == 0
    assert follow.score(f, nobody, beta={1: 1.0}).count() == 0
    with pytest.raises(ValueError):
        graph.pairs(odd, (0,))
    with pytest.raises(ValueError):
        swap.all_pairs(f, limit=0)


def test_tokenizer_options(spark):
    df = spark.createDataFrame([(1, "The cat's year-and-a-half, the END"), (2, None), (3, "")], "doc_id long, text string")
    read = lambda **o: {r["doc_id"]: r["units"] for r in tokenize(df, "text", **o).collect()}
    assert read() == {1: ["the", "cat", "s", "year", "and", "a", "half", "the", "end"], 2: [], 3: []}
    assert read(lower=False, inner_punct=True)[1] == ["The", "cat's", "year-and-a-half", "the", "END"]
    stop = spark.createDataFrame([("the",), ("a",)], "unit string")
    assert read(stop=stop)[1] == ["cat", "s", "year", "and", "half", "end"]
    assert read(stem=lambda u: F.substring(u, 1, 2))[1][:2] == ["th", "ca"]


def test_no_sequence_builds_no_graph(spark):
    none = corpus(spark, [["a"]]).where("false")
    f = transition.flow(graph.build(none, (1, 2)))
    assert f.count() == 0 and swap.score(f, None).count() == 0 and follow.score(f, None).count() == 0


def test_all_pairs_in_blocks_are_exact(spark):
    """More blocks than one, over contexts of any degree, and no refusal above the limit."""
    f = flows(spark, B, (1, 2))
    rows = f.transform(swap.work).agg(F.sum(F.col("right_rows") + F.col("left_rows"))).first()[0]
    want = read(swap.score(f, None))
    with pytest.raises(ValueError):
        swap.all_pairs(f, limit=rows - 1)
    for block in (rows, rows // 3):
        close(read(swap.all_pairs(f, limit=rows - 1, block=block)), want)
