"""Gap graphs of growing input.

Two cases. Whole sequences (documents) arrive: edges are a running aggregate of stateless pairs.
Elements of open sequences (events of a user) arrive: a stateful operator keeps the last K units
and the elements that the watermark has not passed, and emits a pair once both ends are final, in
event-time order; elements later than the watermark are dropped, so the graph is the batch graph
of those kept.
"""

from __future__ import annotations

from collections.abc import Iterator, Sequence

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from adjwalk.operators import graph, sequences


def document_pairs(stream: DataFrame, gaps: Sequence[int]) -> DataFrame:
    """(gap, src, dst) of arriving texts: stateless."""
    return graph.pairs(sequences.from_text(stream, "doc_id"), gaps).drop("at")


def edge_counts(pairs: DataFrame) -> DataFrame:
    return pairs.groupBy("gap", "src", "dst").agg(F.count(F.lit(1)).alias("w"))


STATE = "ts array<long>, ids array<long>, units array<string>, tail array<string>"


def event_pairs(stream: DataFrame, gaps: Sequence[int], delay: str = "1 hour") -> DataFrame:
    """(gap, src, dst) of stream(user_id, ts, event_id, event_type)."""
    most, wanted = max(gaps), sorted(gaps)

    def run(key: tuple, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        held: list[tuple] = []
        tail: list[str] = []
        if state.exists:
            ts, ids, names, last = state.get
            held, tail = list(zip(ts, ids, names)), list(last)
        for batch in batches:
            if len(batch):
                micro = batch["ts"].astype("datetime64[us]").astype("int64")
                held += list(zip(micro.tolist(), batch["event_id"].tolist(), batch["event_type"].tolist()))
        mark = state.getCurrentWatermarkMs() * 1000
        held.sort()
        done = [x for x in held if x[0] <= mark]
        held = held[len(done) :]
        out = []
        for _, _, name in done:
            tail.append(name)
            out += [(k, tail[-1 - k], name) for k in wanted if len(tail) > k]
            tail = tail[-most:]
        state.update(([x[0] for x in held], [x[1] for x in held], [x[2] for x in held], tail))
        if held:
            state.setTimeoutTimestamp(max(held[0][0] // 1000 + 1, state.getCurrentWatermarkMs() + 1))
        yield pd.DataFrame(out, columns=["gap", "src", "dst"])

    keyed = stream.select("user_id", "ts", "event_id", "event_type").withWatermark("ts", delay).groupBy("user_id")
    return keyed.applyInPandasWithState(run, "gap int, src string, dst string", STATE, "append", GroupStateTimeout.EventTimeTimeout)
