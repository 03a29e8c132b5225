"""Arrow-batched hooks: a suffix stemmer, average precision as a grouped aggregate, gap pairs as a table function, and a small exact matrix per group."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

SUFFIXES = ("ing", "ion", "ed", "es", "s")  # fixed list, first fit


@F.pandas_udf(T.StringType())
def stem(unit: pd.Series) -> pd.Series:
    def one(word):
        if word is None:
            return None
        for suffix in SUFFIXES:
            if word.endswith(suffix) and len(word) > len(suffix) + 2:
                return word[: -len(suffix)]
        return word

    return unit.map(one)


@F.pandas_udf(T.DoubleType())
def average_precision(rank: pd.Series, hit: pd.Series) -> float:
    order = np.argsort(rank.to_numpy(), kind="stable")
    h = hit.to_numpy()[order]
    return float((h * np.cumsum(h) / rank.to_numpy()[order]).sum() / 10)


@F.udtf(returnType="gap int, src string, dst string")
class GapPairs:
    """gap_pairs(units, K): every pair of units up to K apart."""

    def eval(self, units: list[str], most: int) -> Iterator[tuple]:
        for gap in range(1, most + 1):
            for a, b in zip(units, units[gap:]):
                yield gap, a, b


def exact_follow(flows: DataFrame) -> DataFrame:
    """Two-step forward chances of each small gap graph by a dense product, one graph a group."""

    def run(group: pd.DataFrame) -> pd.DataFrame:
        names = sorted(set(group["src"]) | set(group["dst"]))
        at = {n: i for i, n in enumerate(names)}
        m = np.zeros((len(names), len(names)))
        m[group["src"].map(at), group["dst"].map(at)] = group["p_fwd"]
        square = m @ m
        i, j = np.nonzero(square)
        return pd.DataFrame({"gap": group["gap"].iloc[0], "seed": np.array(names)[i], "node": np.array(names)[j], "p": square[i, j]})

    return flows.select("gap", "src", "dst", "p_fwd").groupBy("gap").applyInPandas(run, "gap int, seed string, node string, p double")
