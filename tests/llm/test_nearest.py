"""The search finds every nearest row, whatever the vectors are."""

import numpy as np
import pytest

from adjwalk.llm import vector_search

N, D = 6000, 32


def rows_of(kind):
    random = np.random.default_rng(5)
    if kind == "long and short":  # the nearest are long rows of any direction
        return random.normal(size=(N, D)) * np.exp(1.5 * random.normal(size=(N, 1)))
    if kind == "tight groups":  # code errors are larger than the distances inside a group
        return np.repeat(random.normal(size=(N // 50, D)), 50, axis=0) + 1e-4 * random.normal(size=(N, D))
    return np.abs(random.standard_cauchy(size=(N, D)))


@pytest.mark.parametrize("kind", ["long and short", "tight groups", "heavy components"])
def test_no_nearest_row_is_missed(spark, kind):
    x = rows_of(kind)
    df = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, embedding array<double>")
    queries = df.where("vec_id % 200 = 0").withColumnRenamed("vec_id", "query_id")
    got = {}
    for r in vector_search.search(df, queries).orderBy("query_id", "rank").collect():
        got.setdefault(r["query_id"], []).append((r["vec_id"], r["score"]))
    assert len(got) == N // 200
    for q, found in got.items():
        score = (x * x[q]).sum(axis=1)
        want = [int(i) for i in np.lexsort((np.arange(N), -score)) if i != q][: vector_search.K]
        assert [i for i, _ in found] == want
        assert [s for _, s in found] == [score[i] for i in want]
