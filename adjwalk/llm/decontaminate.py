"""Operator 9: benchmark decontamination by spaced seeds.

A fixed mask such as 1101011 reads some tokens of a window and ignores the others, so a seed
survives substitutions at the ignored places. Seeds of all masks are taken from every benchmark
item and from every place of every document (tokens are runs of ASCII letters, digits and
non-ASCII characters, A-Z lowered) and joined by hash. Each hit fixes an alignment of document
and item; along it a match counts 1 and a substitution minus `penalty`, and the longest stretch
whose sum is not below 0 is the overlap: with penalty 3 at least three quarters of its tokens agree,
wherever the others stand, at its ends too. A document is contaminated by an item if the overlap
has `least` tokens (all, of a shorter item).

The benchmark side is broadcast in blocks of at most `block` tokens, each scanned against all
documents; no more than one block of it is on the driver at a time.

Edge cases: null, empty and short texts have no seeds and are clean; items of fewer tokens than
the shortest mask are never found; repeated items and ties go to the smallest item id; an empty
table of documents gives no rows, an empty benchmark leaves all documents clean; extra columns
play no part in `scan` and are kept by `clean`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from adjwalk.llm import octets
from adjwalk.llm.tables import bound_batches, table

MASKS = ("110111", "1101011", "11100101")
LEAST, PENALTY, BLOCK, PIECE, CHUNK = 10, 3, 1_000_000, 1 << 20, 1 << 15
MAP = 22
U = np.uint64
_PLACES = np.random.default_rng(5).integers(1, 1 << 63, 64, dtype=np.uint64) | U(1)


def seeds(tokens: np.ndarray, row: np.ndarray, mask: str) -> tuple[np.ndarray, np.ndarray]:
    """(hash, place) of each seed that lies inside one row."""
    span = len(mask)
    m = len(tokens) - span + 1
    if m <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    h = np.full(m, U(len(mask)))
    for j, used in enumerate(mask):
        if used == "1":
            h = h + tokens[j : j + m] * _PLACES[j]
    place = np.flatnonzero(row[span - 1 :] == row[:m])
    return octets.mix(h)[place], place


def _block(items: list[tuple[int, str]], masks) -> dict:
    buf, offs = octets.buffer(pa.array([t for _, t in items], pa.string()))
    tokens, row = octets.word_hashes(buf, offs, octets.NOT_WORD)
    first = np.searchsorted(row, np.arange(len(items) + 1))
    found = {"ids": np.array([i for i, _ in items], np.int64), "tokens": tokens, "first": first, "masks": []}
    for mask in masks:
        h, place = seeds(tokens, row, mask)
        order = np.argsort(h, kind="stable")
        h, place = h[order], place[order]
        bits = np.zeros(1 << MAP, bool)
        bits[(h & U((1 << MAP) - 1)).astype(np.int64)] = True
        found["masks"].append((mask, h, row[place], place - first[row[place]], bits))
    return found


def blocks(benchmark: DataFrame, masks, block: int) -> Iterator[dict]:
    held, size = [], 0
    for r in benchmark.where("text is not null and item_id is not null").select("item_id", "text").orderBy("item_id", "text").toLocalIterator():
        held.append((r["item_id"], r["text"]))
        size += len(r["text"]) // 2 + 1
        if size >= block:
            yield _block(held, masks)
            held, size = [], 0
    if held:
        yield _block(held, masks)


def _overlaps(tokens, begin, end, known, row, item, shift, penalty: int):
    """Length of the longest stretch of each alignment with the agreement, in chunks of one bounded matrix each."""
    out = np.zeros(len(item), np.int64)
    first, sizes = known["first"], np.diff(known["first"])
    order = np.argsort(sizes[item], kind="stable")
    at = 0
    while at < len(order):
        wide = max(1, CHUNK * 32 // max(1, int(sizes[item[order[min(len(order) - 1, at + CHUNK)]]])))
        now = order[at : at + min(CHUNK, wide)]
        at += len(now)
        w = int(sizes[item[now]].max(initial=0))
        q = np.arange(w)
        there = q[None, :] < sizes[item[now]][:, None]
        p = shift[now][:, None] + q[None, :]
        ok = there & (p >= begin[row[now]][:, None]) & (p < end[row[now]][:, None])
        left = known["tokens"][np.minimum(first[item[now]][:, None] + q, len(known["tokens"]) - 1)]
        same = ok & (left == tokens[np.clip(p, 0, len(tokens) - 1)])
        # No stretch of sum 0 or more can hold a place outside the document or the item.
        step = np.where(same, 1, np.where(ok, -penalty, -(w + 1)))
        total = np.concatenate((np.zeros((len(now), 1), np.int64), np.cumsum(step, axis=1)), axis=1)
        # For each stop the first start whose sum is no higher; the rows are searched as one rising array.
        fall = -np.minimum.accumulate(total, axis=1)
        base = np.arange(len(now), dtype=np.int64)[:, None] * (int(fall.max()) + w + 1)
        start = np.searchsorted((fall + base).ravel(), (base - total).ravel()).reshape(total.shape) - np.arange(len(now))[:, None] * (w + 1)
        out[now] = (np.arange(w + 1) - start).max(axis=1)
    return out


def _scan(shared, least: int, penalty: int, clean: bool = False):
    """Rows of SCHEMA, or with `clean` the given rows that no item overlaps."""

    def run(batches):
        known = shared.value
        sizes = np.diff(known["first"])
        need = np.minimum(least, sizes)
        for batch in batches:
            buf, offs = octets.buffer(batch.column(batch.schema.get_field_index("text")))
            n = len(batch)
            items, best_item, best = np.zeros(n, np.int64), np.full(n, -1, np.int64), np.zeros(n, np.int64)
            for lo, hi in octets.slices(offs, PIECE):
                tokens, row = octets.word_hashes(buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo], octets.NOT_WORD)
                if not len(tokens):
                    continue
                begin = np.searchsorted(row, np.arange(hi - lo))
                end = np.searchsorted(row, np.arange(hi - lo), side="right")
                found: list[tuple] = []
                for mask, h, item, offset, bits in known["masks"]:
                    if not len(h):
                        continue
                    s, place = seeds(tokens, row, mask)
                    maybe = np.flatnonzero(bits[(s & U((1 << MAP) - 1)).astype(np.int64)])
                    s, place = s[maybe], place[maybe]
                    a, b = np.searchsorted(h, s), np.searchsorted(h, s, side="right")
                    count = b - a
                    for part in np.array_split(np.arange(len(s)), max(1, int(count.sum()) // (1 << 20) + 1)):
                        c = count[part]
                        if not c.sum():
                            continue
                        which = np.repeat(part, c)
                        k = a[which] + np.arange(int(c.sum())) - np.repeat(np.cumsum(c) - c, c)
                        triple = np.stack((row[place[which]], item[k], place[which] - offset[k]))
                        found.append(np.unique(triple, axis=1))
                if not found:
                    continue
                r, i, shift = np.unique(np.concatenate(found, axis=1), axis=1)
                length = _overlaps(tokens, begin, end, known, r, i, shift, penalty)
                good = length >= need[i]
                r, i, length = r[good], i[good], length[good]
                if not len(r):
                    continue
                order = np.lexsort((known["ids"][i], -length, r))
                top = order[np.concatenate(([True], r[order][1:] != r[order][:-1]))]
                best[lo + r[top]], best_item[lo + r[top]] = length[top], known["ids"][i[top]]
                pairs = np.unique(np.stack((r, known["ids"][i])), axis=1)[0]
                np.add.at(items, lo + pairs, 1)
            if clean:
                yield batch.filter(pa.array(items == 0))
                continue
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(items), pa.array(best_item, mask=best == 0), pa.array(best)], ["doc_id", "n_items", "best_item", "best_overlap"])

    return run


SCHEMA = "doc_id long, n_items long, best_item long, best_overlap long"


def scan(docs: DataFrame, benchmark: DataFrame, masks=MASKS, least: int = LEAST, penalty: int = PENALTY, block: int = BLOCK) -> DataFrame:
    """docs(doc_id, text), benchmark(item_id, text) -> doc_id, n_items, best_item, best_overlap, contaminated."""
    plain = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    context = docs.sparkSession.sparkContext
    found = [plain.mapInArrow(_scan(context.broadcast(known), least, penalty), SCHEMA) for known in blocks(benchmark, masks, block)]
    if not found:
        out = plain.select("doc_id", F.lit(0).cast("long").alias("n_items"), F.lit(None).cast("long").alias("best_item"), F.lit(0).cast("long").alias("best_overlap"))
    elif len(found) == 1:
        out = found[0]
    else:
        out = found[0]
        for more in found[1:]:
            out = out.unionByName(more)
        best = F.max(F.struct("best_overlap", (-F.col("best_item")).alias("item")))
        out = out.groupBy("doc_id").agg(F.sum("n_items").alias("n_items"), best.alias("best"))
        out = out.select("doc_id", "n_items", F.when(F.col("n_items") > 0, -F.col("best.item")).alias("best_item"), F.col("best.best_overlap").alias("best_overlap"))
    return out.withColumn("contaminated", F.col("n_items") > 0)


def clean(docs: DataFrame, benchmark: DataFrame, masks=MASKS, least: int = LEAST, penalty: int = PENALTY, block: int = BLOCK) -> DataFrame:
    """docs without the contaminated rows; each row is judged by its own text, whatever its id, and never moves."""
    bound_batches(docs.sparkSession)
    context, left = docs.sparkSession.sparkContext, docs
    for known in blocks(benchmark, masks, block):
        left = left.mapInArrow(_scan(context.broadcast(known), least, penalty, True), docs.schema)
    return left


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


ORACLE = None
