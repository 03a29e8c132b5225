"""Operator 8: quality classifier as a sparse ensemble of rules over text statistics.

1. Statistics of every whole text, vectorised over its bytes, words and lines.
2. On a bounded sample of labelled rows (`SAMPLE`, by hash of doc_id) gradient-boosted small trees are
   grown; every path from a root to a node is a rule, a conjunction of limits on statistics.
3. A lasso logistic regression over all rules keeps few of them; its strength is chosen on a part of the sample.
4. The rules left are compiled into one Spark column expression over the statistics.

Labels come only from the rows the caller passes; score inputs are the statistics alone.

Edge cases: a null text counts as empty and is scored; repeated labels of a document are
averaged, null ones ignored; without labels of both kinds the score is the smoothed share of
label 1; an empty table gives no rows; extra columns are kept by `keep_good`, unused by `query`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from adjwalk.llm import octets
from adjwalk.llm.tables import table

SAMPLE, TREES, DEPTH, PIECE, ACCEPT = 6000, 40, 3, 1 << 20, 0.7
STATISTICS = (
    "log_bytes", "log_words", "word_bytes", "letters", "digits", "capitals", "stops", "symbols", "spaces",
    "lines_per_word", "distinct_words", "top_word", "distinct_trigrams", "distinct_lines", "line_bytes",
    "longest_word", "long_words", "plain_words", "odd_endings", "ended_lines", "non_ascii", "capital_words",
)


def _class(*spans) -> np.ndarray:
    out = np.zeros(256, np.int32)
    for lo, hi in spans:
        out[lo:hi] = 1
    return out


_LETTER = _class((65, 91), (97, 123), (128, 256))
_SMALL = _class((97, 123), (128, 256))
_CAPITAL = _class((65, 91))
_DIGIT = _class((48, 58))
_STOP = _class((33, 34), (44, 45), (46, 47), (58, 60), (63, 64))
_SYMBOL = _class((33, 34), (35, 39), (42, 44), (60, 63), (64, 65), (91, 97), (123, 127))
_BLANK = octets.SPACE.astype(np.int32)
_HIGH = _class((128, 256))
_END = _class((33, 34), (46, 47), (63, 64))


def _per_row(values: np.ndarray, offs: np.ndarray) -> np.ndarray:
    sums = np.concatenate(([0], np.cumsum(values, dtype=np.int64)))
    return (sums[offs[1:]] - sums[offs[:-1]]).astype(float)


def _distinct(h: np.ndarray, row: np.ndarray, n: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Per row: values, distinct values, count of the commonest."""
    total, kinds, top = np.bincount(row, minlength=n).astype(float), np.zeros(n), np.zeros(n)
    if len(h):
        order = np.lexsort((h, row))
        h, r = h[order], row[order]
        cut = np.flatnonzero(np.concatenate(([True], (h[1:] != h[:-1]) | (r[1:] != r[:-1]))))
        count = np.diff(np.append(cut, len(h)))
        kinds = np.bincount(r[cut], minlength=n).astype(float)
        np.maximum.at(top, r[cut], count)
    return total, kinds, top


def statistics(buf: np.ndarray, offs: np.ndarray) -> np.ndarray:
    """(rows, statistics) of the texts; shares of nothing are 0 (distinct shares 1)."""
    n = len(offs) - 1
    size = np.diff(offs).astype(float)
    letters, small, capitals = (_per_row(c[buf], offs) for c in (_LETTER, _SMALL, _CAPITAL))
    start, end, row = octets.word_bounds(buf, offs)
    words = np.bincount(row, minlength=n).astype(float)
    length = end - start
    sums = octets.prefix_sums(octets.LOWER[buf])
    h = octets.range_hash(sums, start, end)
    _, kinds, top = _distinct(h, row, n)
    inside = row[2:] == row[:-2]
    grams = octets.mix(h[:-2] * np.uint64(3) + h[1:-1] * np.uint64(5) + h[2:] * np.uint64(7))[inside] if len(h) > 2 else h[:0]
    gram_total, gram_kinds, _ = _distinct(grams, row[:-2][inside] if len(h) > 2 else row[:0], n)
    newline = np.zeros(256, bool)
    newline[10] = True
    ls, le, lrow = octets.word_bounds(buf, offs, newline)
    line_total, line_kinds, _ = _distinct(octets.range_hash(sums, ls, le), lrow, n)
    over = lambda a, b: np.divide(a, b, out=np.zeros(n), where=b > 0)
    share = lambda a, b: np.where(b > 0, over(a, b), 1.0)
    longest = np.zeros(n)
    np.maximum.at(longest, row, length)
    letter_sums = np.concatenate(([0], np.cumsum(_SMALL[buf])))
    middle = letter_sums[np.maximum(end - 1, start)] - letter_sums[np.minimum(start + 1, end)]
    plain = (middle == np.maximum(length - 2, 0)) & (_LETTER[buf[start]] == 1) & ((_SMALL | _STOP)[buf[end - 1]] == 1)
    by_word = lambda x: over(np.bincount(row, weights=x, minlength=n), words)
    return np.stack(
        (
            np.log1p(size), np.log1p(words), over(size, words), over(letters, size), over(_per_row(_DIGIT[buf], offs), size),
            over(capitals, capitals + small), over(_per_row(_STOP[buf], offs), words), over(_per_row(_SYMBOL[buf], offs), words), over(_per_row(_BLANK[buf], offs), size),
            over(line_total, words), share(kinds, words), over(top, words), share(gram_kinds, gram_total), share(line_kinds, line_total), over(size, line_total),
            longest, by_word(length >= 16), by_word(plain), by_word(_SYMBOL[buf[end - 1]]), over(np.bincount(lrow, weights=_END[buf[le - 1]], minlength=n), line_total), over(_per_row(_HIGH[buf], offs), size), by_word(_CAPITAL[buf[start]]),
        ),
        axis=1,
    )


def _measure(names, prefix=""):
    def run(batches):
        for batch in batches:
            buf, offs = octets.buffer(batch.column(batch.schema.get_field_index("text")))
            parts = [statistics(buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo]) for lo, hi in octets.slices(offs, PIECE)]
            made = np.concatenate(parts) if parts else np.zeros((0, len(STATISTICS)))
            yield pa.RecordBatch.from_arrays([*[batch.column(c) for c in names], *[pa.array(made[:, k].copy()) for k in range(len(STATISTICS))]], [*names, *(prefix + x for x in STATISTICS)])

    return run


def measure(docs: DataFrame, keep: str = "doc_id") -> DataFrame:
    """docs(keep, text) -> keep and a column for each statistic."""
    fields = ", ".join([f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(keep).schema] + [f"{s} double" for s in STATISTICS])
    return docs.select(keep, "text").mapInArrow(_measure([keep]), fields)


def _tree(x: np.ndarray, bins: np.ndarray, edges: list, residual: np.ndarray, curve: np.ndarray, depth: int, least: int):
    """Paths of one small regression tree as lists of (statistic, limit, above?), with leaf updates."""
    rules, update = [], np.zeros(len(x))

    def grow(rows: np.ndarray, path: list, left: int) -> None:
        if path:
            rules.append(list(path))
        best = None
        if left and len(rows) >= 2 * least:
            for f in range(x.shape[1]):
                b = bins[rows, f]
                k = len(edges[f]) + 1
                g = np.cumsum(np.bincount(b, weights=residual[rows], minlength=k))
                c = np.cumsum(np.bincount(b, minlength=k))
                ok = (c[:-1] >= least) & (c[-1] - c[:-1] >= least)
                if ok.any():
                    gain = np.where(ok, g[:-1] ** 2 / np.maximum(c[:-1], 1) + (g[-1] - g[:-1]) ** 2 / np.maximum(c[-1] - c[:-1], 1), -1)
                    j = int(np.argmax(gain))
                    if best is None or gain[j] > best[0] + 1e-12:
                        best = (gain[j], f, j)
        if best is None or best[0] <= residual[rows].sum() ** 2 / len(rows) + 1e-9:
            update[rows] = residual[rows].sum() / (curve[rows].sum() + 1.0)
            return
        _, f, j = best
        low = bins[rows, f] <= j
        for side, above in ((rows[low], False), (rows[~low], True)):
            grow(side, [*path, (f, float(edges[f][j]), above)], left - 1)

    grow(np.arange(len(x)), [], depth)
    return rules, update


def _fires(rule, x: np.ndarray) -> np.ndarray:
    out = np.ones(len(x), bool)
    for f, limit, above in rule:
        out &= (x[:, f] > limit) if above else (x[:, f] <= limit)
    return out


def _lasso(r: np.ndarray, y: np.ndarray, strength: float, steps: int = 300) -> tuple[float, np.ndarray]:
    """Logistic regression with an L1 penalty by accelerated proximal gradient steps; the constant is free."""
    n, m = r.shape
    a = np.concatenate((np.ones((n, 1)), r), axis=1)
    bound = 0.25 * np.linalg.norm(a, 2) ** 2 / n + 1e-9
    w, z, t = np.zeros(m + 1), np.zeros(m + 1), 1.0
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(a @ z, -30, 30)))
        new = z - a.T @ (p - y) / n / bound
        new[1:] = np.sign(new[1:]) * np.maximum(np.abs(new[1:]) - strength / bound, 0)
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        z, w, t = new + (t - 1) / t2 * (new - w), new, t2
    return float(w[0]), w[1:]


def fit(x: np.ndarray, y: np.ndarray, trees: int = TREES, depth: int = DEPTH) -> tuple[float, list[tuple[list, float]]]:
    """(constant, [(rule, weight)]): a rule is a list of (statistic, limit, above?)."""
    if len(y) < 20 or y.min() == y.max():
        share = (y.sum() + 1) / (len(y) + 2)
        return float(np.log(share / (1 - share))), []
    edges = [np.unique(np.quantile(x[:, f], np.linspace(0.01, 0.99, 64))) for f in range(x.shape[1])]
    bins = np.stack([np.searchsorted(e, x[:, f], side="left") for f, e in enumerate(edges)], axis=1)
    score = np.full(len(y), np.log((y.mean() + 1e-6) / (1 - y.mean() + 1e-6)))
    kept: dict[tuple, list] = {}
    random = np.random.default_rng(11)
    for _ in range(trees):
        p = 1 / (1 + np.exp(-score))
        drawn = np.sort(random.choice(len(y), max(20, len(y) // 2), replace=False))
        rules, _ = _tree(x[drawn], bins[drawn], edges, (y - p)[drawn], (p * (1 - p))[drawn], depth, max(5, len(y) // 400))
        _, update = _tree(x, bins, edges, y - p, p * (1 - p), depth, max(5, len(y) // 400))
        score += 0.3 * update
        for rule in rules:
            kept.setdefault(tuple(sorted(rule)), rule)
    rules, columns, seen = [], [], set()
    for rule in kept.values():
        fires = _fires(rule, x)
        if 0 < fires.sum() < len(y) and (mark := fires.tobytes()) not in seen:
            seen.add(mark)
            rules.append(rule)
            columns.append(fires)
    if not rules:
        return float(score[0]), []
    r = np.stack(columns, axis=1).astype(float)
    test = np.arange(len(y)) % 5 == 0
    best = None
    for strength in (0.02, 0.008, 0.003, 0.001):
        b, w = _lasso(r[~test], y[~test], strength)
        p = np.clip(1 / (1 + np.exp(-(b + r[test] @ w))), 1e-6, 1 - 1e-6)
        loss = float(-np.mean(y[test] * np.log(p) + (1 - y[test]) * np.log(1 - p)))
        if best is None or loss < best[0] - 1e-4:
            best = (loss, strength)
    b, w = _lasso(r, y, best[1])
    return b, [(rule, float(v)) for rule, v in zip(rules, w) if abs(v) > 1e-6]


def compile_rules(constant: float, rules, prefix: str = "") -> Column:
    """The score of the ensemble as an expression over the statistics, whose columns may have a prefix."""
    total = F.lit(constant)
    for rule, weight in rules:
        fires = F.lit(True)
        for f, limit, above in rule:
            c = F.col(prefix + STATISTICS[f])
            fires = fires & ((c > limit) if above else (c <= limit))
        total = total + F.when(fires, F.lit(weight)).otherwise(0.0)
    return 1 / (1 + F.exp(-total))


def learn(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE):
    """Model from at most `sample` labelled documents, those whose ids hash lowest."""
    rows = labels.where("quality is not null and doc_id is not null").groupBy("doc_id").agg(F.avg("quality").alias("quality"))
    chosen = rows.orderBy(F.md5(F.col("doc_id").cast("string")), "doc_id").limit(sample).collect()
    spark = docs.sparkSession
    if not chosen:
        return fit(np.zeros((0, len(STATISTICS))), np.zeros(0))
    few = F.broadcast(spark.createDataFrame([(int(r["doc_id"]), float(r["quality"])) for r in chosen], "doc_id long, quality double"))
    texts = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").join(few, "doc_id", "left_semi")
    found = {r[0]: r[1:] for r in measure(texts).limit(4 * sample).collect()}
    ids = [r["doc_id"] for r in chosen if r["doc_id"] in found]
    truth = {r["doc_id"]: r["quality"] for r in chosen}
    x = np.array([found[i] for i in ids], float).reshape(len(ids), len(STATISTICS))
    return fit(x, np.array([1.0 if truth[i] >= 0.5 else 0.0 for i in ids]))


def held_out(doc_id: Column) -> Column:
    return F.crc32(doc_id.cast("string").cast("binary")) % 4 == 2


def score(docs: DataFrame, labels: DataFrame, accept: float = ACCEPT) -> DataFrame:
    """docs(doc_id, text) -> doc_id, held_out, score, predicted; labels of held-out rows are never read."""
    model = learn(docs, labels.where(~held_out(F.col("doc_id"))))
    rated = measure(docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")).select("doc_id", compile_rules(*model).alias("score"))
    return rated.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "score", (F.col("score") >= accept).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, labels: DataFrame, accept: float = ACCEPT) -> DataFrame:
    """docs that the classifier accepts; each row is judged by its own text, whatever its id, and never moves."""
    model, names = learn(docs, labels.where(~held_out(F.col("doc_id")))), docs.columns
    fields = T.StructType([*docs.schema.fields, *[T.StructField("__" + s, T.DoubleType()) for s in STATISTICS]])
    rated = docs.mapInArrow(_measure(names, "__"), fields)
    return rated.where(compile_rules(*model, prefix="__") >= accept).select(*[F.col(f"`{c}`") for c in names])


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


ORACLE = None
