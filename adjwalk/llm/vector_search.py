"""Operator 3: maximum inner product search with score-aware anisotropic four-bit codes.

Training, on a bounded sample (`SAMPLE` rows, by hash of vec_id): coarse centroids, then 16
codewords for each pair of dimensions of what the centroid leaves. The loss weighs the error
parallel to the vector `eta` times the error across it, because only the former moves the large
inner products; codes are found by coordinate descent over the subspaces, codewords by the
weighted least squares of the same loss.

Index: every row gets its cell and its code. Cells are split into blocks of rows, so one vector
repeated in a third of all rows fills many blocks; every row keeps how far its code is from it.
Search: a query meets every block of rows; the sums of its table entries rank the rows of a block, and
the best `rerank` of them are scored exactly in double precision from the original vectors. The k-th of these
scores is a floor: a row's score is at most that of its code plus the lengths of the query and of the code's error
multiplied, so rows whose bound is under the floor are out and all others are scored exactly too. The best
`k` of each block meet per query. So no row is missed, whatever the vectors are; codes that fit badly
cost exact scores. `probed` under 1 leaves out the cells of least centroid score: an approximation.

Broadcast: centroids and codewords, at most CELLS * d + 16 * d numbers.

Edge cases: rows without an id and vectors that are null, zero, of another length than most of the sample, or hold null
or non-finite components take no part; equal scores go to the smaller vec_id, in the code ranking
as well; with fewer than k candidates all are returned; an empty table gives no rows; repeated
ids of a query are candidates only under other ids; extra columns play no part.
"""

from __future__ import annotations

import math

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from adjwalk.llm.tables import cut, table, width

K, EVERY, SAMPLE, CELLS, RERANK = 20, 20, 8192, 64, 60
PROBED = 1.0  # share of the cells that a query looks into; under 1 rows are missed
SLACK = 1e-9  # share of the lengths that rounding may add to a bound
ROWS, QUERIES = 4096, 1024  # rows and queries of one block
THRESHOLD = 0.2  # inner products under this share of the norms don't matter to the loss


def _matrix(column: pa.Array, d: int | None) -> tuple[np.ndarray, np.ndarray]:
    """(places, vectors) of the usable rows."""
    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
    bounds = column.offsets.to_numpy().astype(np.int64)
    values = column.values
    raw = values.cast(pa.float64()).fill_null(float("nan")).to_numpy(zero_copy_only=False)
    lengths = np.diff(bounds)
    there = np.array(column.is_valid()) & (lengths > 0)
    if d is None:
        if not there.any():
            return np.zeros(0, np.int64), np.zeros((0, 0))
        d = int(np.bincount(lengths[there]).argmax())
    rows = np.flatnonzero(there & (lengths == d))
    x = raw[bounds[rows][:, None] + np.arange(d)] if len(rows) else np.zeros((0, d))
    ok = np.isfinite(x).all(axis=1) & (x != 0).any(axis=1)
    return rows[ok], x[ok]


def _kmeans(x: np.ndarray, k: int, rounds: int = 12) -> np.ndarray:
    random = np.random.default_rng(3)
    centroids = x[np.sort(random.choice(len(x), k, replace=False))].copy()
    for _ in range(rounds):
        near = _nearest(x, centroids)
        sums, count = np.zeros_like(centroids), np.bincount(near, minlength=k)
        np.add.at(sums, near, x)
        used = count > 0
        centroids[used] = sums[used] / count[used, None]
    return centroids


def _nearest(x: np.ndarray, centroids: np.ndarray) -> np.ndarray:
    return np.argmin((centroids**2).sum(axis=1)[None, :] - 2 * x @ centroids.T, axis=1)


class Quantiser:
    """Centroids, codewords (subspaces, 16, 2) and the weight of the parallel error."""

    def __init__(self, x: np.ndarray, cells: int, rounds: int = 4):
        self.d = x.shape[1]
        self.pad = self.d % 2
        self.eta = max(1.0, (self.d - 1) * THRESHOLD**2 / (1 - THRESHOLD**2))
        self.centroids = _kmeans(x, min(cells, len(x)))
        rest = self._rest(x, _nearest(x, self.centroids))
        self.words = np.stack([self._start(rest[:, 2 * m : 2 * m + 2]) for m in range(rest.shape[1] // 2)])
        for _ in range(rounds):
            codes = self._codes(rest, x)
            self._fit(rest, x, codes)

    def _rest(self, x, cell):
        rest = x - self.centroids[cell]
        return np.pad(rest, ((0, 0), (0, self.pad)))

    @staticmethod
    def _start(sub: np.ndarray) -> np.ndarray:
        words = _kmeans(sub, min(16, len(sub)), 6)
        return np.pad(words, ((0, 16 - len(words)), (0, 0)), mode="edge")

    def _unit(self, x):
        return np.pad(x / np.linalg.norm(x, axis=1, keepdims=True), ((0, 0), (0, self.pad)))

    def _codes(self, rest, x, sweeps: int = 2) -> np.ndarray:
        n, m = len(rest), len(self.words)
        u = self._unit(x).reshape(n, m, 2)
        r = rest.reshape(n, m, 2)
        codes = np.zeros((n, m), np.uint8)
        parallel = np.zeros((n, m))
        for sweep in range(sweeps + 1):
            total = parallel.sum(axis=1)
            for j in range(m):
                e = r[:, j, None, :] - self.words[j][None]
                loss, along = (e**2).sum(axis=2), (e * u[:, j, None, :]).sum(axis=2)
                if sweep:
                    loss = loss + (self.eta - 1) * ((total - parallel[:, j])[:, None] + along) ** 2
                best = np.argmin(loss, axis=1)
                codes[:, j] = best
                now = along[np.arange(n), best]
                total += now - parallel[:, j]
                parallel[:, j] = now
        return codes

    def _fit(self, rest, x, codes) -> None:
        n, m = codes.shape
        u = self._unit(x).reshape(n, m, 2)
        r = rest.reshape(n, m, 2)
        parallel = np.stack([((r[:, j] - self.words[j][codes[:, j]]) * u[:, j]).sum(axis=1) for j in range(m)], axis=1)
        total = parallel.sum(axis=1)
        extra = self.eta - 1
        for j in range(m):
            others = total - parallel[:, j]
            outer = np.eye(2)[None] + extra * u[:, j, :, None] * u[:, j, None, :]
            right = r[:, j] + extra * u[:, j] * (others + (r[:, j] * u[:, j]).sum(axis=1))[:, None]
            for w in range(16):
                own = codes[:, j] == w
                if own.sum() >= 3:
                    self.words[j][w] = np.linalg.solve(outer[own].sum(axis=0), right[own].sum(axis=0))

    def encode(self, x: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        cell = _nearest(x, self.centroids)
        return cell, self._codes(self._rest(x, cell), x)

    def errors(self, x: np.ndarray, cell: np.ndarray, codes: np.ndarray) -> np.ndarray:
        """How far each row is from what its cell and code say."""
        said = self.words[np.arange(len(self.words))[None], codes].reshape(len(x), -1)
        return np.linalg.norm(self._rest(x, cell) - said, axis=1)

    def tables(self, q: np.ndarray) -> np.ndarray:
        """(queries, subspaces, 16): what each codeword adds to the score."""
        parts = np.pad(q, ((0, 0), (0, self.pad))).reshape(len(q), -1, 2)
        return np.einsum("qmd,mwd->qmw", parts, self.words)


def _pack(codes: np.ndarray) -> np.ndarray:
    codes = np.pad(codes, ((0, 0), (0, codes.shape[1] % 2)))
    return codes[:, 0::2] | codes[:, 1::2] << 4


def _unpack(packed: np.ndarray, m: int) -> np.ndarray:
    out = np.empty((len(packed), packed.shape[1] * 2), np.uint8)
    out[:, 0::2], out[:, 1::2] = packed & 15, packed >> 4
    return out[:, :m]


def _binary(x: np.ndarray) -> pa.Array:
    x = np.ascontiguousarray(x)
    step = x.shape[1] * x.itemsize
    offsets = np.arange(len(x) + 1, dtype=np.int32) * step
    return pa.Array.from_buffers(pa.binary(), len(x), [None, pa.py_buffer(offsets), pa.py_buffer(x)])


def _array(column: pa.ChunkedArray, kind, wide: int) -> np.ndarray:
    return np.frombuffer(b"".join(column.to_pylist()), kind).reshape(-1, wide)


def _index(shared):
    def run(batches):
        model = shared.value
        for batch in batches:
            rows, x = _matrix(batch.column(1), model.d)
            if not len(rows):
                continue
            ids = batch.column(0).to_numpy(zero_copy_only=False)[rows].astype(np.int64)
            for lo in range(0, len(rows), 4096):
                part = x[lo : lo + 4096]
                cell, codes = model.encode(part)
                columns = [pa.array(ids[lo : lo + 4096]), pa.array(cell.astype(np.int32)), _binary(_pack(codes)), pa.array(model.errors(part, cell, codes)), _binary(part)]
                yield pa.RecordBatch.from_arrays(columns, ["vec_id", "cell", "code", "error", "vector"])

    return run


def _probes(shared, probes: int):
    def run(batches):
        model = shared.value
        for batch in batches:
            rows, x = _matrix(batch.column(1), model.d)
            if not len(rows):
                continue
            ids = batch.column(0).to_numpy(zero_copy_only=False)[rows].astype(np.int64)
            best = np.argsort(-(x @ model.centroids.T), axis=1, kind="stable")[:, :probes]
            yield pa.RecordBatch.from_arrays([pa.array(ids), pa.array(best.astype(np.int32).tolist(), pa.list_(pa.int32())), _binary(x)], ["query_id", "cells", "query"])

    return run


def _meet(shared, k: int, rerank: int):
    """One block of queries against one block of rows."""

    def run(queries: pa.Table, rows: pa.Table) -> pa.Table:
        out = {"query_id": [], "vec_id": [], "score": []}
        model = shared.value
        if len(queries) and len(rows):
            rows = rows.sort_by("vec_id")
            ids, code, x = rows["vec_id"].to_numpy(), _unpack(_array(rows["code"], np.uint8, (len(model.words) + 1) // 2), len(model.words)), _array(rows["vector"], np.float64, model.d)
            names, q = queries["query_id"].to_numpy(), _array(queries["query"], np.float64, model.d)
            centroid = model.centroids[int(rows["cell"][0].as_py())]
            spread = rows["error"].to_numpy() + SLACK * (np.linalg.norm(x, axis=1) + rows["error"].to_numpy() + np.linalg.norm(centroid))
            long = np.linalg.norm(q, axis=1)
            step = max(1, (1 << 19) // len(ids))
            for lo in range(0, len(q), step):
                part = q[lo : lo + step]
                tables = model.tables(part)
                rough = np.repeat((part @ centroid)[:, None], len(ids), axis=1)
                for j in range(len(model.words)):
                    rough += tables[:, j][:, code[:, j]]
                for i in range(len(part)):
                    other = ids != names[lo + i]
                    if len(ids) > rerank > k:
                        some = np.argpartition(-rough[i], rerank)[:rerank]
                        some = some[other[some]]
                        floor = np.sort((x[some] * part[i]).sum(axis=1))[-k] if len(some) >= k else -np.inf
                        other &= ~(rough[i] + long[lo + i] * spread < floor)
                    near = np.flatnonzero(other)
                    score = (x[near] * part[i]).sum(axis=1)
                    top = np.lexsort((ids[near], -score))[:k]
                    out["query_id"].append(np.full(len(top), names[lo + i]))
                    out["vec_id"].append(ids[near[top]])
                    out["score"].append(score[top])
        none = {"query_id": np.int64, "vec_id": np.int64, "score": np.float64}
        return pa.table({c: np.concatenate(v).astype(none[c]) if v else np.zeros(0, none[c]) for c, v in out.items()})

    return run


def train(vectors: DataFrame, sample: int = SAMPLE, cells: int = CELLS) -> Quantiser | None:
    """Quantiser of vectors(vec_id, embedding), or None without usable vectors."""
    rows = vectors.where("embedding is not null and vec_id is not null").orderBy(F.md5(F.col("vec_id").cast("string")), "vec_id").limit(sample).select("embedding").toArrow()
    _, x = _matrix(rows["embedding"], None)
    if not len(x):
        return None
    count = vectors.count()
    return Quantiser(x, max(1, min(cells, count // 64)))


def search(vectors: DataFrame, queries: DataFrame, k: int = K, rerank: int = RERANK, probed: float = PROBED, model: Quantiser | None = None) -> DataFrame:
    """vectors(vec_id, embedding), queries(query_id, embedding) -> query_id, rank, vec_id, score."""
    spark = vectors.sparkSession
    model = model or train(vectors)
    if model is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    shared = spark.sparkContext.broadcast(model)
    probes = max(min(16, len(model.centroids)), math.ceil(probed * len(model.centroids)))
    vectors, queries = vectors.where("vec_id is not null"), queries.where("query_id is not null")
    index = cut(vectors.select("vec_id", "embedding").mapInArrow(_index(shared), "vec_id long, cell int, code binary, error double, vector binary"), "index")
    asked = queries.select("query_id", "embedding").mapInArrow(_probes(shared, probes), "query_id long, cells array<int>, query binary")
    asked = cut(asked, "queries")
    # At most CELLS rows each: how many blocks a cell and its queries are dealt into.
    rows_of = {r["cell"]: r["count"] for r in index.groupBy("cell").count().collect()}
    asked_of = {r["cell"]: r["count"] for r in asked.select(F.explode("cells").alias("cell")).groupBy("cell").count().collect()}
    blocks = [(c, math.ceil(n / ROWS), math.ceil(asked_of.get(c, 0) / QUERIES)) for c, n in rows_of.items() if asked_of.get(c)]
    if not blocks:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score double")
    plan = F.broadcast(spark.createDataFrame(blocks, "cell int, row_blocks int, query_blocks int"))
    salt = lambda c, n: F.pmod(F.xxhash64(c), F.col(n)).cast("int")
    every = lambda n: F.explode(F.sequence(F.lit(0), F.col(n) - 1))
    rows = index.join(plan, "cell").select("*", salt("vec_id", "row_blocks").alias("row_block"), every("query_blocks").alias("query_block"))
    probing = asked.select("query_id", "query", F.explode("cells").alias("cell")).join(plan, "cell")
    probing = probing.select("*", salt("query_id", "query_blocks").alias("query_block"), every("row_blocks").alias("row_block"))
    key = ["cell", "row_block", "query_block"]
    left = probing.select(*key, "query_id", "query").repartition(width(spark), *key).groupBy(*key)
    right = rows.select(*key, "vec_id", "code", "error", "vector").repartition(width(spark), *key).groupBy(*key)
    found = left.cogroup(right).applyInArrow(_meet(shared, k, rerank), "query_id long, vec_id long, score double")
    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings").select(F.col("vec_id").cast("long").alias("vec_id"), "embedding")
    asked = vectors.where(F.col("vec_id") % EVERY == 0).select(F.col("vec_id").alias("query_id"), "embedding")
    return search(vectors, asked)


ORACLE = None
