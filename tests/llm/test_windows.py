"""Windows of any length, anchors that do not depend on what stands around them, and revisits by id and payload."""

import hashlib
import random

import numpy as np
import pytest

from adjwalk.llm import suffix_dedup, warc

from tests.llm.test_operators import brute_repeats, rows


@pytest.mark.parametrize("window", (255, 256, 300, 1000))
def test_windows_of_any_length(spark, window):
    rng = random.Random(window)
    passage = "".join(rng.choices("abcdefgh ", k=window + 150))
    texts = [(k, "".join(rng.choices("abcdefgh ", k=rng.randint(20, 900))) + passage[rng.randint(0, 60) :] + "".join(rng.choices("abcdefgh ", k=rng.randint(0, 300)))) for k in range(12)]
    got = rows(suffix_dedup.digest_repeats(spark.createDataFrame(texts, "doc_id long, text string"), window=window))
    assert got == brute_repeats(texts, window) and sum(r[1] for r in got.values()) > 0


def test_anchors_are_alike_in_slices_of_any_size():
    rng = np.random.default_rng(4)
    row = rng.integers(97, 105, 3000).astype(np.uint8)
    alone = suffix_dedup._cells_of(row, np.array([0, len(row)]), 100, 24)
    before = rng.integers(97, 105, 200_000).astype(np.uint8)
    both = suffix_dedup._cells_of(np.concatenate((before, row)), np.array([0, len(before), len(before) + len(row)]), 100, 24)
    second = both[2] == 1
    assert all((a == b[second]).all() for a, b in zip((alone[0], alone[1], alone[3], alone[4]), (both[0], both[1], both[3], both[4])))


def test_only_cells_that_may_share_a_window_are_sorted(spark):
    rng = random.Random(8)
    some = lambda k: "".join(rng.choices("abcdefghijklmnop ", k=k))
    short, long = some(45), some(112)
    apart = [(k, some(150) + short + some(150)) for k in range(8)]
    alike = [(k + 8, some(150) + long + some(150)) for k in range(8)]
    kinds = lambda texts: {r["doc_id"] for r in suffix_dedup._kinds(spark.createDataFrame(texts, "doc_id long, text string"), 100, 24).collect() if r["kind"] == "sort"}
    assert kinds(apart) == set() and kinds(apart + alike) == {k for k, _ in alike}
    got = rows(suffix_dedup.digest_repeats(spark.createDataFrame(apart + alike, "doc_id long, text string")))
    assert got == brute_repeats(apart + alike, 100) and sum(r[1] for r in got.values()) >= 7 * 112


def test_revisits_go_by_id_and_payload(spark):
    a, b = "a" * 1500, "b" * 1200
    pages = spark.createDataFrame([(1, None, a), (5, None, a), (1, None, b), (None, None, a), (None, None, b[:50])], "page_id long, url string, html string")
    got = {(r["page_id"], r["digest"]): r["refers_to"] for r in warc.plan_records(pages).collect()}
    sha = lambda x: hashlib.sha1(x.encode()).hexdigest()
    assert got == {(1, sha(a)): 5, (5, sha(a)): None, (1, sha(b)): None, (None, sha(a)): 5, (None, sha(b[:50])): None}
    unnamed = spark.createDataFrame([(None, None, a), (None, None, a)], "page_id long, url string, html string")
    assert [r["refers_to"] for r in warc.plan_records(unnamed).collect()] == [None, None]
