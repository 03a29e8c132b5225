"""Operator 1: removal of repeated passages by suffix arrays, externally sorted shard by shard.

A passage window is `window` bytes of one document; one that also starts earlier (smaller id, or
same document and smaller start) is removed, whatever else is removed. Steps:

1. Cells. Each window picks the least hash of its `gram`-byte grams, leftmost first: its anchor.
   Runs of windows with one anchor are cells; equal windows pick equal grams, so they lie in
   cells of one anchor, and anchors deal out the work exactly. A repeat of a cell inside one
   Arrow batch is settled there, so that a passage shared by a third of all documents reaches
   its shard once a batch.
2. Repeats. Cells are dealt and sorted by anchor in the JVM. A cell equal to an earlier one is
   removed whole; an anchor with one text needs no more. A window holds at least half of its other
   bytes on one side of its anchor, so of the other anchors only those first cells go on that share
   such a half, by its hash, with another text.
3. Shards. The texts of those cells are dealt by anchor and each shard is put in suffix order by
   `induced.sort_suffixes`; suffixes that share `window` bytes stand together, and all but the
   earliest of them are repeats. A shard over `memory` bytes waits on the task's disk in parts by
   anchor, and a part over it is sorted with its queues and arrays in files.
4. Spans are merged per document and cut out.

Equality of cells rests on 64-bit anchor and 64-bit content hashes together; windows of cells
that differ are compared by the suffix order of their bytes.

Edge cases: a null text counts as empty; texts shorter than the window are kept whole; a null id counts as
one above all others; a repeated row is the same text and no repeat of itself; an empty table gives no rows.
Extra columns are carried by `strip_repeats` and may have any name.
"""

from __future__ import annotations

import hashlib
import os
import tempfile
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from adjwalk.llm import octets
from adjwalk.llm.induced import Scratch, sort_suffixes
from adjwalk.llm.tables import cut, given_id, known_id, known_ids, table, width

WINDOW, GRAM, PIECE = 100, 24, 1 << 20
U = np.uint64
PLACE = U(32)  # bits of a place in a slice


def _cells_of(buf: np.ndarray, offs: np.ndarray, window: int, gram: int):
    """anchor, content, row, start in the row, windows: of every cell."""
    n = len(buf)
    lengths = np.diff(offs)
    fit = np.flatnonzero(lengths >= window)
    if not len(fit):
        return None
    sums = octets.prefix_sums(buf)
    at = np.arange(n - gram + 1)
    grams = octets.range_hash(sums, at, at + gram)
    # The upper half of each hash, then the place: ties go to the leftmost gram, alike in equal windows wherever they stand.
    key = grams >> PLACE << PLACE | at.astype(np.uint64)
    w, span, low = window - gram + 1, 1, key
    while span * 2 <= w:
        low = np.minimum(low[:-span], low[span:])
        span *= 2
    m = len(key) - w + 1
    low = np.minimum(low[:m], low[w - span : w - span + m])
    valid = np.zeros(n + 1, np.int8)
    valid[offs[fit]] += 1
    valid[offs[fit] + lengths[fit] - window + 1] -= 1
    place = np.flatnonzero(np.cumsum(valid[:n]))
    anchor = (low[place] & ((U(1) << PLACE) - U(1))).astype(np.int64)
    cuts = np.concatenate(([0], np.flatnonzero((anchor[1:] != anchor[:-1]) | (place[1:] != place[:-1] + 1)) + 1, [len(place)]))
    start, count = place[cuts[:-1]], np.diff(cuts)
    row = np.searchsorted(offs[1:], start, side="right")
    a, end, half = anchor[cuts[:-1]], start + count + window - 1, (window - gram) // 2
    ahead = _side(sums, a - half, a + gram, a - half >= start)
    behind = _side(sums, a, a + gram + half, a + gram + half <= end)
    return grams[a], octets.range_hash(sums, start, end), row, start - offs[row], count, ahead, behind


def _side(sums: np.ndarray, start: np.ndarray, end: np.ndarray, held: np.ndarray) -> np.ndarray:
    """32 bits of the hash of each range that its cell holds, -1 for the others."""
    out = np.full(len(start), -1, np.int64)
    out[held] = (octets.range_hash(sums, start[held], end[held]) >> U(32)).astype(np.int64)
    return out


CELLS = "anchor long, content long, doc_id long, start long, count long, ahead int, behind int"


def _find_cells(window: int, gram: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column(0).to_numpy(zero_copy_only=False)
            buf, offs = octets.buffer(batch.column(1))
            found = []
            for lo, hi in octets.slices(offs, PIECE):
                cells = _cells_of(buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo], window, gram)
                if cells is not None:
                    found.append((cells[0], cells[1], ids[lo + cells[2]], *cells[3:]))
            if not found:
                continue
            anchor, content, doc, start, count, ahead, behind = (np.concatenate(x) for x in zip(*found))
            order = np.lexsort((start, doc, content, anchor))
            a, c = anchor[order], content[order]
            again = np.concatenate(([False], (a[1:] == a[:-1]) & (c[1:] == c[:-1])))
            first = order[np.maximum.accumulate(np.where(again, 0, np.arange(len(order))))]
            itself = (doc[order] == doc[first]) & (start[order] == start[first])  # of a repeated row
            keep = order[~again]
            yield _rows(anchor[keep].view(np.int64), content[keep].view(np.int64), doc[keep], start[keep], count[keep], ahead[keep], behind[keep])
            spans = order[again & ~itself]
            if len(spans):
                spans = spans[np.lexsort((start[spans], doc[spans]))]
                d, s, e = _merge(doc[spans], start[spans], start[spans] + count[spans] - 1 + window)
                yield _rows(octets.mix(d.astype(np.uint64) * U(0x9E3779B97F4A7C15) + s.astype(np.uint64)).view(np.int64), None, d, s, e - s)

    return run


def _rows(anchor, content, doc, start, count, *sides) -> pa.RecordBatch:
    content = pa.nulls(len(doc), pa.int64()) if content is None else pa.array(content)
    sides = [pa.array(x.astype(np.uint32).view(np.int32), mask=x < 0) for x in sides] or [pa.nulls(len(doc), pa.int32())] * 2
    return pa.RecordBatch.from_arrays([pa.array(anchor), content, pa.array(doc.astype(np.int64)), pa.array(start.astype(np.int64)), pa.array(count.astype(np.int64)), *sides], ["anchor", "content", "doc_id", "start", "count", "ahead", "behind"])


def _merge(doc: np.ndarray, start: np.ndarray, end: np.ndarray):
    """Union of spans sorted by (doc, start); spans that touch are joined."""
    if not len(doc):
        return doc, start, end
    group = np.concatenate(([0], np.cumsum(doc[1:] != doc[:-1])))
    step = int(end.max()) + 2  # lifts each document above the one before
    reach = np.maximum.accumulate(end + group * step)
    new = np.concatenate(([True], start[1:] + group[1:] * step > reach[:-1]))
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(doc)) - 1
    return doc[first], start[first], reach[last] - group[last] * step


def _slice_texts(window: int):
    def run(batches):
        for batch in batches:
            buf, offs = octets.buffer(batch.column("text"))
            ids = batch.column("doc_id").to_numpy()
            wanted = batch.column("wanted")
            bounds = wanted.offsets.to_numpy()
            flat = wanted.flatten()
            anchor, start, count = (flat.field(i).to_numpy() for i in range(3))
            bounds = bounds - bounds[0]
            for lo in range(0, len(ids), 64):
                hi = min(len(ids), lo + 64)
                at = np.arange(bounds[lo], bounds[hi])
                row = np.repeat(np.arange(lo, hi), np.diff(bounds[lo : hi + 1]))
                fit = start[at] + count[at] + window - 1 <= offs[row + 1] - offs[row]  # another row may share the id
                at, row = at[fit], row[fit]
                raw = buf.tobytes() if lo == 0 and hi == len(ids) else buf[offs[lo] : offs[hi]].tobytes()
                base = 0 if lo == 0 and hi == len(ids) else int(offs[lo])
                begin = offs[row] + start[at] - base
                texts = [raw[b : b + c + window - 1] for b, c in zip(begin.tolist(), count[at].tolist())]
                yield pa.RecordBatch.from_arrays([pa.array(anchor[at]), pa.array(ids[row]), pa.array(start[at]), pa.array(count[at]), pa.array(texts, pa.binary())], ["anchor", "doc_id", "start", "count", "body"])

    return run


SPANS = "doc_id long, start long, count long"


def _sort_cells(batches, window: int, memory: int) -> pa.RecordBatch:
    """The cells' suffixes in order, then the windows that are not the first of their text."""
    doc, start, count = (np.concatenate([b.column(k).to_numpy() for b in batches]) for k in (1, 2, 3))
    size = np.concatenate([np.diff(octets.buffer(b.column(4))[1]) for b in batches])
    scratch = Scratch(memory)
    begin = np.concatenate(([0], np.cumsum(size + 1)[:-1]))
    text = scratch.array(int(size.sum()) + len(size), np.int16)
    at = 0
    for b in batches:
        body, offs = octets.buffer(b.column(4))
        row = np.repeat(np.arange(len(offs) - 1), np.diff(offs))
        text[at + np.arange(len(body)) + row] = body.astype(np.int16) + 1
        at += len(body) + len(offs) - 1
    suffixes, common = sort_suffixes(text, memory, scratch, window)
    cell = np.searchsorted(begin, suffixes, side="right") - 1
    offset = suffixes - begin[cell]
    group = np.cumsum(common < window)
    ok = offset < count[cell]
    cell, offset, group = cell[ok], offset[ok], group[ok]
    where = start[cell] + offset
    order = np.lexsort((where, doc[cell], group))
    g = group[order]
    again = np.concatenate((np.zeros(min(1, len(g)), bool), g[1:] == g[:-1]))
    first = order[np.maximum.accumulate(np.where(again, 0, np.arange(len(g))))] if len(g) else order
    later = order[(doc[cell[order]] != doc[cell[first]]) | (where[order] != where[first])]
    d, s = doc[cell[later]], where[later]
    order = np.lexsort((s, d))
    d, s, e = _merge(d[order], s[order], s[order] + window)
    scratch.close()
    return pa.RecordBatch.from_arrays([pa.array(d), pa.array(s), pa.array(e - s)], ["doc_id", "start", "count"])


PARTS = 64


def _sort_shard(window: int, memory: int):
    """A shard in one go, or beyond `memory` in parts by anchor that wait on the task's own disk; no window lies in two parts."""

    def run(batches):
        held, size, folder, files = [], 0, None, {}

        def spill():
            for batch in held:
                part = (octets.mix(batch.column(0).to_numpy().view(np.uint64)) % U(PARTS)).astype(np.int64)
                for k in np.unique(part).tolist():
                    if k not in files:
                        sink = pa.OSFile(f"{folder.name}/{k}", "wb")
                        files[k] = (sink, pa.ipc.new_stream(sink, batch.schema))
                    files[k][1].write_batch(batch.take(pa.array(np.flatnonzero(part == k))))
            held.clear()

        for batch in batches:
            held.append(batch)
            size += batch.nbytes
            if size > memory:
                folder = folder or tempfile.TemporaryDirectory(prefix="shard-")
                spill()
        if folder is None:
            if sum(map(len, held)):
                yield _sort_cells(held, window, memory)
            return
        spill()
        for k, (sink, writer) in sorted(files.items()):
            writer.close()
            sink.close()
            with pa.memory_map(f"{folder.name}/{k}") as source:
                yield _sort_cells(list(pa.ipc.open_stream(source)), window, memory)
            os.unlink(f"{folder.name}/{k}")
        folder.cleanup()

    return run


def repeated_spans(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, memory: int = 96 << 20) -> DataFrame:
    """docs(doc_id, text) -> (doc_id, start, count): byte spans to remove; they may overlap."""
    return _spans(known_ids(docs), window, gram, memory)


def _kinds(docs: DataFrame, window: int, gram: int) -> DataFrame:
    """(kind, anchor, doc_id, start, count) of the cells that are removed whole (`whole`, or `cell` in windows) or hold windows to sort."""
    cells = docs.mapInArrow(_find_cells(window, gram), CELLS)
    same = Window.partitionBy("anchor", "content").orderBy("doc_id", "start")
    shared = Window.partitionBy("anchor")
    ranked = (
        cells.repartition(width(docs.sparkSession), "anchor")
        .withColumn("first", F.rank().over(same) == 1)
        .withColumn("mixed", F.min("content").over(shared) != F.max("content").over(shared))
    )
    kind = F.when(F.col("content").isNull(), "whole").when(~F.col("first"), "cell").when(F.col("mixed"), "sort")
    # A window has half of what its anchor leaves on one side of it or the other: a cell that shares neither side shares no window.
    met = [F.col(c).isNotNull() & (F.min("content").over(near) != F.max("content").over(near)) for c in ("ahead", "behind") for near in [Window.partitionBy("anchor", c)]]
    judged = ranked.withColumn("kind", kind).where("kind is not null").withColumn("met", met[0] | met[1]).where("kind <> 'sort' or met")
    return judged.select("kind", "anchor", "doc_id", "start", "count")


def _spans(docs: DataFrame, window: int = WINDOW, gram: int = GRAM, memory: int = 96 << 20) -> DataFrame:
    """The spans of docs whose ids are known: their ids can't be null, so this join with the texts and a later one share one exchange."""
    if not 0 < gram <= window:
        raise ValueError("the gram must fit the window")
    spark = docs.sparkSession
    found = cut(_kinds(docs, window, gram))
    wanted = found.where("kind = 'sort'").groupBy("doc_id").agg(F.collect_list(F.struct("anchor", "start", "count")).alias("wanted"))
    texts = wanted.join(docs, "doc_id").select("doc_id", "text", "wanted").mapInArrow(_slice_texts(window), "anchor long, doc_id long, start long, count long, body binary")
    # Twice the session's width: a sort holds several arrays of its shard's length.
    sorted_out = texts.repartition(2 * width(spark), "anchor").mapInArrow(_sort_shard(window, memory), SPANS)
    plain = found.where("kind <> 'sort'").select("doc_id", "start", F.when(F.col("kind") == "cell", F.col("count") + window - 1).otherwise(F.col("count")).alias("count"))
    return plain.unionByName(sorted_out)


def _cut_texts(make, names):
    def run(batches):
        for batch in batches:
            buf, offs = octets.buffer(batch.column("text"))
            raw = buf.tobytes()
            spans = batch.column("__spans" if "__spans" in batch.schema.names else "spans")
            flat = spans.flatten()
            bounds = spans.offsets.to_numpy()
            bounds = bounds - bounds[0]
            start, count = flat.field(0).to_numpy(), flat.field(1).to_numpy()
            doc = np.repeat(np.arange(len(spans)), np.diff(bounds))
            order = np.lexsort((start, doc))
            d, s, e = _merge(doc, start[order], (start + count)[order])
            cuts = np.searchsorted(d, np.arange(len(spans) + 1))
            out = []
            for i in range(len(spans)):
                base, end = int(offs[i]), int(offs[i + 1])
                at, kept, removed = base, [], 0
                for k in range(cuts[i], cuts[i + 1]):
                    if e[k] > end - base:  # of another row with this id
                        continue
                    kept.append(raw[at : base + int(s[k])])
                    at = base + int(e[k])
                    removed += int(e[k] - s[k])
                kept.append(raw[at:end])
                out.append(make(kept, end - base, removed, cuts[i + 1] - cuts[i]))
            keep = [batch.column(c) for c in names]
            yield keep, out

    return run


def _with_spans(docs: DataFrame, spans: DataFrame) -> DataFrame:
    merged = spans.groupBy("doc_id").agg(F.collect_list(F.struct("start", "count")).alias("spans"))
    empty = F.array().cast("array<struct<start:bigint,count:bigint>>")
    return docs.join(merged, "doc_id", "left").withColumn("spans", F.coalesce("spans", empty))


def _digest(batches):
    def make(kept, size, removed, n):
        h = hashlib.sha256()
        for part in kept:
            h.update(part)
        return size, removed, n, h.hexdigest()

    for (ids,), out in _cut_texts(make, ["doc_id"])(batches):
        size, removed, n, digest = zip(*out) if out else ((), (), (), ())
        yield pa.RecordBatch.from_arrays([ids, pa.array(size, pa.int64()), pa.array(removed, pa.int64()), pa.array(n, pa.int64()), pa.array(digest, pa.string())], ["doc_id", "n_bytes", "n_removed", "n_spans", "kept_sha256"])


def _strip(names):
    def make(kept, size, removed, n):
        return b"".join(kept).decode("utf-8", "ignore")

    def run(batches):
        at = names.index("text")

        def noted():
            for batch in batches:
                seen.append(batch.column("text").is_null())
                yield batch

        seen: list[pa.Array] = []
        for columns, out in _cut_texts(make, names)(noted()):
            columns[at] = pa.array(out, pa.string(), mask=np.array(seen.pop(0)))
            yield pa.RecordBatch.from_arrays(columns, names)

    return run


def digest_repeats(docs: DataFrame, **options) -> DataFrame:
    """One row per document: sizes before and removed, spans, and the hash of what is kept."""
    docs = known_ids(docs)
    out = _with_spans(docs, _spans(docs, **options)).select("doc_id", "text", "spans").mapInArrow(_digest, "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string")
    return out.withColumn("doc_id", given_id("doc_id"))


def strip_repeats(docs: DataFrame, **options) -> DataFrame:
    """docs with the repeats cut out of `text` (broken characters at a cut go too); other columns as they were."""
    spans = _spans(known_ids(docs), **options).groupBy(F.col("doc_id").alias("__id")).agg(F.collect_list(F.struct("start", "count")).alias("spans"))
    spans = spans.withColumnRenamed("spans", "__spans")
    joined = docs.withColumn("__id", known_id()).join(spans, "__id", "left").drop("__id")
    empty = F.array().cast("array<struct<start:bigint,count:bigint>>")
    return joined.withColumn("__spans", F.coalesce("__spans", empty)).mapInArrow(_strip(docs.columns), docs.schema)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest_repeats(table(spark, sf_dir, "documents").select("doc_id", "text"))


ORACLE = None
