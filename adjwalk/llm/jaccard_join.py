"""Operator 4: exact Jaccard join of word-shingle sets, size-aware with light and heavy sets.

Nodes of the join are distinct sets: documents with equal sets share a 64-bit signature (with the
size) and are linked without any pair. All elements have one global order, frequent ones last, so
sets that are similar enough share an element among the first few of each (their prefix), and two
elements among the first few plus one.

* Light sets (at most `boundary` elements) list every 2-subset of their lengthened prefix; two
  light sets can only be similar if they list a subset in common.
* Heavy sets are found by inverted lists of single prefix elements, which light sets large
  enough to match a heavy one join too.
* The boundary minimises the summed cost: subsets listed against entries times the mean list
  length, both from a histogram of all set sizes.

"Frequent" is a bit in a map of 2**22 bits, which is all that is broadcast. The count from which an
element is frequent is the least that fills no more than an eighth of the map, so it rises with the
corpus; every choice of bits is a valid order, so it moves cost, never results.

Only connectivity is asked for, so a group of many near copies is never expanded into all pairs:
first each list is chained over the first elements of its sets, chained pairs are verified on
whole texts and joined into components; then sets are compared with the hubs of each list that
still meets in two components; then only pairs of different components that meet early enough
in both prefixes, and share enough of them, are verified. What is left out is provably below
the threshold or already connected.

Edge cases: null, empty and blank texts have empty sets, linked with nothing; fewer words than
the shingle make one element of all; copies and ties share a component; an empty table gives no
rows; extra columns play no part. A null id counts as one above all others (a component of such
rows alone has a null id); repeated rows are in one component.
"""

from __future__ import annotations

import math
from collections import Counter
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from adjwalk.llm import octets
from adjwalk.llm.components import components, extend, neighbourhoods
from adjwalk.llm.tables import KEY, cut, given_id, keyed, known_ids, sieve, table, width

SIZE, THRESHOLD, PIECE = 4, Fraction(85, 100), 1 << 20
BITS = 22
FREQUENT, LOCAL, HELD = 12, 3, 1 << 20  # an element of at least FREQUENT sets is ordered last; a task reports those it saw LOCAL times in HELD
LEVELS = 16  # doublings of FREQUENT that are tried
LIGHT_MOST = 64
FIRST, HUBS, LARGE, HEAD = 4, 3, 8, 3  # places that are chained, hubs of a list, entries of a large list, large lists that a set names
U = np.uint64


def _least_partner(n: int, t: Fraction) -> int:
    return -(-t.numerator * n // t.denominator)


def prefix(n: int, t: Fraction) -> int:
    return n - _least_partner(n, t) + 1 if n else 0


def overlap(a: int, b: int, t: Fraction) -> int:
    return -(-t.numerator * (a + b) // (t.numerator + t.denominator))


def _signature(s: np.ndarray) -> int:
    return int(octets.mix(np.array([(octets.mix(s).sum(dtype=np.uint64)) ^ U(len(s))], np.uint64)).view(np.int64)[0])


def _sets(batches, size: int):
    """(rows, sets) of a few rows at a time."""
    for batch in batches:
        buf, offs = octets.buffer(batch.column("text"))
        for lo, hi in octets.slices(offs, PIECE):
            yield batch.slice(lo, hi - lo), octets.shingle_sets(buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo], size)


def _survey(size: int, t: Fraction):
    """Rows (kind, a, b, c, d): 0 document, set size, signature, text hash; 1 element, count; 2 set size, sets; 3 sums of counts and their squares."""

    def run(batches):
        seen, sizes = set(), Counter()
        totals = [0, 0]
        for rows, sets in _sets(batches, size):
            sigs, tops = [], []
            for s in sets:
                sig = _signature(s) if len(s) else 0
                sigs.append(sig)
                if len(s) and sig not in seen:
                    if len(seen) > 200_000:
                        seen.clear()
                    seen.add(sig)
                    sizes[min(len(s), LIGHT_MOST + 1)] += prefix(len(s), t) if len(s) > LIGHT_MOST else 1
                    tops.append(s)
            yield _five(np.zeros(len(sets)), rows.column("doc_id"), np.array([len(s) for s in sets]), np.array(sigs, np.int64), rows.column("hash"))
            if tops:
                pending.append(np.concatenate(tops))
                if sum(map(len, pending)) > HELD:
                    yield from flush(totals)
        yield from flush(totals)
        if sizes:
            k = np.array(sorted(sizes), np.int64)
            yield _five(np.full(len(k), 2), k, np.array([sizes[x] for x in k.tolist()]))
            yield _five(np.array([3]), np.array([totals[0]]), np.array([totals[1]]))

    pending: list[np.ndarray] = []

    def flush(totals):
        if not pending:
            return
        values, counts = np.unique(np.concatenate(pending), return_counts=True)
        pending.clear()
        totals[0] += int(counts.sum())
        totals[1] += int((counts.astype(np.int64) ** 2).sum())
        often = counts >= LOCAL
        if often.any():
            yield _five(np.ones(int(often.sum())), values[often].view(np.int64), counts[often])

    return run


def _five(kind, a, b, c=None, d=None):
    whole = [pa.nulls(len(kind), pa.int64()) if x is None else x if isinstance(x, pa.Array) else pa.array(np.asarray(x).astype(np.int64)) for x in (kind, a, b, c, d)]
    return pa.RecordBatch.from_arrays(whole, ["kind", "a", "b", "c", "d"])


def boundary(histogram: dict[int, int], heavy_entries: int, mean_list: float, t: Fraction) -> int:
    """The size up to which listing subsets costs less than scanning lists, over all sets."""
    best, best_cost = 0, None
    for x in range(LIGHT_MOST + 1):
        cost = heavy_entries * mean_list
        for n, sets in histogram.items():
            p = prefix(n, t)
            cost += sets * ((p + 1) * p / 2 if n <= x else p * mean_list)
            if _least_partner(x + 1, t) <= n <= x:
                cost += sets * p
        if best_cost is None or cost < best_cost:
            best, best_cost = x, cost
    return best


def _entries(size: int, t: Fraction, light: int, frequent):
    """Rows (element, sig, n, place, single): the keys under which each distinct set is listed."""
    lowest = _least_partner(light + 1, t)

    def run(batches):
        seen = set()
        bits = np.unpackbits(np.frombuffer(frequent.value, np.uint8), bitorder="little").astype(bool)
        mask = U((1 << BITS) - 1)
        for _, sets in _sets(batches, size):
            keys, sigs, ns, places, singles = [], [], [], [], []
            for s in sets:
                n = len(s)
                if n < 2:  # a set of one element is similar to its copies alone
                    continue
                sig = _signature(s)
                if sig in seen:
                    continue
                if len(seen) > 200_000:
                    seen.clear()
                seen.add(sig)
                often = bits[(s & mask).astype(np.int64)]
                ordered = np.concatenate((s[~often], s[often])) if often.any() else s
                p = prefix(n, t)
                if n <= light:
                    head = np.sort(ordered[: p + 1])
                    i, j = np.triu_indices(len(head), 1)
                    keys.append(octets.mix(head[i] * U(0x9E3779B97F4A7C15) + octets.mix(head[j])))
                    places.append(np.zeros(len(i), np.int32))
                    singles.append(np.zeros(len(i), bool))
                    sigs.append((sig, len(i)))
                    ns.append((n, len(i)))
                if n > light or n >= lowest:
                    keys.append(ordered[:p])
                    places.append(np.arange(p, dtype=np.int32))
                    singles.append(np.ones(p, bool))
                    sigs.append((sig, p))
                    ns.append((n, p))
            if keys:
                counts = [c for _, c in sigs]
                yield pa.RecordBatch.from_arrays(
                    [
                        pa.array(np.concatenate(keys).view(np.int64)),
                        pa.array(np.repeat(np.array([x for x, _ in sigs], np.int64), counts)),
                        pa.array(np.repeat(np.array([x for x, _ in ns], np.int32), counts)),
                        pa.array(np.concatenate(places)),
                        pa.array(np.concatenate(singles)),
                    ],
                    ["element", "sig", "n", "place", "single"],
                )

    return run


def _compare(size: int, t: Fraction):
    """Rows (u, v) of the pairs whose whole texts are similar enough."""

    def run(batches):
        for batch in batches:
            sets: dict[int, np.ndarray] = {}
            for side in ("u", "v"):
                ids = batch.column(side).to_pylist()
                fresh = {}
                for k, i in enumerate(ids):
                    if i not in sets and i not in fresh:
                        fresh[i] = k
                if fresh:
                    buf, offs = octets.buffer(batch.column(f"text_{side}").take(pa.array(list(fresh.values()))))
                    names = list(fresh)
                    for lo, hi in octets.slices(offs, PIECE):
                        sets.update(zip(names[lo:hi], octets.shingle_sets(buf[offs[lo] : offs[hi]], offs[lo : hi + 1] - offs[lo], size)))
            good = []
            for a, b in zip(batch.column("u").to_pylist(), batch.column("v").to_pylist()):
                x, y = sets[a], sets[b]
                if len(x) > len(y):
                    x, y = y, x
                if not len(x):
                    good.append(False)
                    continue
                at = np.searchsorted(y, x)
                both = int((y[np.minimum(at, len(y) - 1)] == x).sum())
                good.append(t.denominator * both >= t.numerator * (len(x) + len(y) - both))
            keep = pa.array(good, pa.bool_())
            yield pa.RecordBatch.from_arrays([batch.column("u").filter(keep), batch.column("v").filter(keep)], ["u", "v"])

    return run


def _verify(pairs: DataFrame, people: DataFrame, docs: DataFrame, size: int, t: Fraction) -> DataFrame:
    """pairs(u, v) of signatures -> those whose texts are similar.

    Only texts of a pair are moved.
    """
    ends = pairs.select(F.col("u").alias("sig")).union(pairs.select(F.col("v").alias("sig"))).distinct()
    asked = cut(people.join(ends, "sig", "left_semi").select("sig", "rep.doc_id", "rep.hash"), "asked")
    near = sieve(docs, asked, "doc_id", "hash").where("__maybe").select("doc_id", "hash", "text").dropDuplicates(["doc_id", "hash"])
    of = lambda end: asked.select(F.col("sig").alias(end), F.col("doc_id").alias(f"id_{end}"), F.col("hash").alias(f"hash_{end}"))
    text = lambda end: near.select(F.col("doc_id").alias(f"id_{end}"), F.col("hash").alias(f"hash_{end}"), F.col("text").alias(f"text_{end}"))
    full = pairs.join(of("u"), "u").join(of("v"), "v").join(text("u"), ["id_u", "hash_u"]).join(text("v"), ["id_v", "hash_v"])
    return cut(full.select("u", "v", "text_u", "text_v").mapInArrow(_compare(size, t), "u long, v long"), "links")


def _bits(counts: DataFrame) -> np.ndarray:
    """The map of frequent elements of counts(a, f), in words of 64 bits; at most 2**(BITS - 6) rows reach the driver.

    A row holds a word for each doubling of the least count, of which the fullest that may be is taken.
    """
    bit = F.col("a").bitwiseAND((1 << BITS) - 1)
    word = F.call_function("shiftleft", F.lit(1).cast("long"), bit.bitwiseAND(63).cast("int"))
    some = counts.where(F.col("f") >= FREQUENT).groupBy(F.shiftright(bit, 6).alias("at"))
    found = some.agg(*[F.bit_or(F.when(F.col("f") >= FREQUENT << k, word).otherwise(0)).alias(f"w{k}") for k in range(LEVELS)]).toArrow()
    for k in range(LEVELS):
        out = np.zeros(1 << (BITS - 6), np.int64)
        out[found["at"].to_numpy()] = found[f"w{k}"].to_numpy()
        if int(np.bitwise_count(out).sum()) <= 1 << (BITS - 3):
            break
    return out


def _components(docs: DataFrame, size: int, threshold: Fraction) -> DataFrame:
    """doc_id, n_shingles, component_id, with the stand-ins of null ids."""
    t = Fraction(threshold)
    if not Fraction(1, 2) < t <= 1:
        raise ValueError("the threshold must be over 1/2 and at most 1")
    spark = docs.sparkSession
    docs = known_ids(docs).withColumn("hash", F.xxhash64("text"))
    survey = cut(docs.mapInArrow(_survey(size, t), "kind long, a long, b long, c long, d long"), "survey")
    sets = survey.where("kind = 0").select(F.col("a").alias("doc_id"), F.col("b").alias("n"), F.col("c").alias("sig"), F.col("d").alias("hash"))
    people = sets.where("n > 0").groupBy("sig", "n").agg(F.min(F.struct("doc_id", "hash")).alias("rep"))

    # What reaches the driver is of bounded size: the words of the map, set sizes (65 at most), two sums.
    bits = np.zeros(1 << (BITS - 6), np.int64)

    def mark(counts: DataFrame):
        np.bitwise_or(bits, _bits(counts), out=bits)
        return spark.sparkContext.broadcast(bits.tobytes())

    frequent = mark(survey.where("kind = 1").groupBy("a").agg(F.sum("b").alias("f")))
    counted = {r["a"]: r["m"] for r in survey.where("kind = 2").groupBy("a").agg(F.sum("b").alias("m")).collect()}
    heavy = counted.pop(LIGHT_MOST + 1, 0)
    seen, squares = survey.where("kind = 3").agg(F.coalesce(F.sum("a"), F.lit(0)), F.coalesce(F.sum("b"), F.lit(0))).first()
    light = boundary(counted, heavy, squares / seen if seen else 1.0, t)

    # Large families show in the survey of any task; what else is frequent is counted where it counts, in the lists.
    entry = "element long, sig long, n int, place int, single boolean"
    lists = docs.select("text").mapInArrow(_entries(size, t, light, frequent), entry).where("single").groupBy(F.col("element").alias("a"))
    frequent = mark(lists.agg(F.count(F.lit(1)).alias("f")))
    listed = docs.select("text").mapInArrow(_entries(size, t, light, frequent), entry).repartition(width(spark), "element")
    by = Window.partitionBy("element")
    # Neighbours of a list are of like size and otherwise in an order of its own, so that a group
    # of near copies is chained in another order by each element that it shares.
    step = F.floor(F.ln("n") * F.lit(2 / -math.log(t)))
    chain = by.orderBy(step, F.xxhash64("sig", "element"), "sig")
    shared = (
        listed.withColumn("before", F.lag("sig").over(chain))
        .withColumn("before_n", F.lag("n").over(chain))
        .withColumn("least", F.min("sig").over(by))
        .withColumn("most", F.max("sig").over(by))
        .where("least <> most and (before is null or before <> sig)")
        .drop("least", "most")
    )
    shared = cut(shared, "lists")
    fits = F.least("n", "before_n").cast("long") * t.denominator >= F.greatest("n", "before_n").cast("long") * t.numerator
    chained = shared.where((F.col("place") < FIRST) & F.col("before").isNotNull()).where(fits)
    chained = cut(chained.select(F.least("sig", "before").alias("u"), F.greatest("sig", "before").alias("v")).distinct(), "pairs")
    links = _verify(chained, people, docs, size, t)

    # The first common element of two similar sets stands, in each, before more places than the set
    # can miss; and in one of them before what it can miss of a set of its own size: so of every pair
    # one entry is shallow. A group that shares only what all its sets have further back makes no pair.
    up = lambda x, y: -F.floor(-(x / y))
    need = lambda a, b: up((a + b).cast("long") * t.numerator, F.lit(t.numerator + t.denominator))
    entries = shared.drop("before", "before_n").withColumn("shallow", ~F.col("single") | (F.col("place") <= F.col("n") - need(F.col("n"), F.col("n"))))

    def can_meet(n, place, m, other):
        early = ~F.col("single") | ((F.greatest(n, m) > light) & (place <= n - need(n, m)) & (other <= m - need(n, m)))
        return early & (F.least(n, m).cast("long") * t.denominator >= F.greatest(n, m).cast("long") * t.numerator)

    def open_lists(joined: DataFrame) -> DataFrame:
        """Entries of the lists that meet in two components."""
        placed = entries.join(joined.withColumnRenamed("node", "sig"), "sig", "left").withColumn("component", F.coalesce("component", "sig"))
        return placed.withColumn("low", F.min("component").over(by)).withColumn("high", F.max("component").over(by)).where("low <> high").drop("low", "high")

    # Sets with few elements of their own stand early in the lists of what their family shares: they
    # are the ones to link the others to.
    front = by.orderBy("place", "sig").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    entry_of = F.struct("place", "sig", "n", "component")
    hubs = open_lists(neighbourhoods(links)).select("*", *[F.nth_value(entry_of, k).over(front).alias(f"hub{k}") for k in range(1, HUBS + 1)])

    def with_hub(hub: str) -> DataFrame:
        near = (F.col("sig") != F.col(f"{hub}.sig")) & (F.col("component") != F.col(f"{hub}.component")) & can_meet(F.col("n"), F.col("place"), F.col(f"{hub}.n"), F.col(f"{hub}.place"))
        return hubs.where(near).select(F.least("sig", f"{hub}.sig").alias("u"), F.greatest("sig", f"{hub}.sig").alias("v"))

    to_hub = with_hub("hub1")
    for k in range(2, HUBS + 1):
        to_hub = to_hub.unionByName(with_hub(f"hub{k}"))
    to_hub = cut(to_hub.distinct().join(chained, ["u", "v"], "left_anti"), "pairs")
    links = cut(links.unionByName(_verify(to_hub, people, docs, size, t)), "links")
    tested = chained.unionByName(to_hub)

    joined = components(links)
    placed = open_lists(joined).withColumn("large", F.col("single") & (F.count(F.lit(1)).over(by) >= LARGE))
    # Two sets of a family meet in many of its large lists; the first of them in the order is enough, where it is among the first few of both.
    heads = placed.where("large").groupBy("sig").agg(F.transform(F.slice(F.array_sort(F.collect_list(F.struct("place", "element"))), 1, HEAD), lambda x: x["element"]).alias("head"))
    placed = placed.join(heads, "sig", "left").withColumn("head", F.when(F.col("large"), F.col("head")))
    a = placed.where("shallow").select("element", "single", "large", F.col("head").alias("ha"), F.col("sig").alias("u"), F.col("n").alias("nu"), F.col("place").alias("pu"), F.col("component").alias("cu"))
    b = placed.select("element", F.col("single").alias("single_v"), "shallow", F.col("head").alias("hb"), F.col("sig").alias("v"), F.col("n").alias("nv"), F.col("place").alias("pv"), F.col("component").alias("cv"))
    once = (F.col("u") < F.col("v")) | ~F.col("shallow")
    first = ~F.col("large") | F.coalesce(a["element"] == F.try_element_at(F.array_intersect("ha", "hb"), F.lit(1)), F.lit(True))
    met = a.join(b, (a["element"] == b["element"]) & (F.col("single") == F.col("single_v")) & (F.col("cu") != F.col("cv")) & once & can_meet(F.col("nu"), F.col("pu"), F.col("nv"), F.col("pv")) & first)
    swap = F.col("u") > F.col("v")
    met = met.select(*[F.when(swap, F.col(y)).otherwise(F.col(x)).alias(z) for x, y, z in (("u", "v", "u"), ("v", "u", "v"), ("nu", "nv", "nu"), ("nv", "nu", "nv"))])
    met = cut(met.distinct().join(tested, ["u", "v"], "left_anti"), "met")
    # One of the two whole prefixes ends first in the order: what it misses of the other must be affordable.
    heads = shared.where("single").groupBy("sig").agg(F.collect_list("element").alias("head"))
    full = met.join(heads.select(F.col("sig").alias("u"), F.col("head").alias("hu")), "u", "left").join(heads.select(F.col("sig").alias("v"), F.col("head").alias("hv")), "v", "left")
    common = F.size(F.array_intersect("hu", "hv"))
    missing = lambda n: F.col(n) - up(F.col(n).cast("long") * t.numerator, F.lit(t.denominator)) + 1 - common <= F.col(n) - need(F.col("nu"), F.col("nv"))
    left = full.where((F.greatest("nu", "nv") <= light) | missing("nu") | missing("nv")).select("u", "v")
    more = _verify(cut(left, "pairs"), people, docs, size, t)
    joined = cut(extend(joined, more), "components")

    names = people.join(joined.withColumnRenamed("node", "sig"), "sig", "left").withColumn("component", F.coalesce("component", "sig"))
    least = names.groupBy("component").agg(F.min("rep").alias("first"))
    names = names.select("sig", "n", "component").join(least, "component").select("sig", "n", "first")
    out = sets.join(names, ["sig", "n"], "left")
    return out.select("doc_id", "hash", F.col("n").alias("n_shingles"), F.coalesce("first", F.struct("doc_id", "hash")).alias("first"))


def jaccard_components(docs: DataFrame, size: int = SIZE, threshold: Fraction = THRESHOLD) -> DataFrame:
    """docs(doc_id, text) -> doc_id, n_shingles, component_id."""
    out = _components(docs, size, threshold).withColumn("component_id", F.col("first.doc_id"))
    return out.select(given_id("doc_id").alias("doc_id"), "n_shingles", given_id("component_id").alias("component_id"))


def keep_one(docs: DataFrame, size: int = 5, threshold: Fraction = Fraction(8, 10)) -> DataFrame:
    """docs with one row of each component: that of the smallest id, and of its texts that of the least hash.

    Rows without shingles all stay. Only rows that may go are moved.
    """
    found = cut(_components(docs, size, threshold).select(F.col("doc_id").alias("__id"), F.col("hash").alias("__text"), "n_shingles", "first"), "found")
    bad = found.where((F.col("__id") != F.col("first.doc_id")) | (F.col("__text") != F.col("first.hash"))).select(*KEY)
    again = found.where("n_shingles > 0").groupBy(*KEY).agg(F.count(F.lit(1)).alias("n")).where("n > 1").select(*KEY)
    asked = cut(bad.distinct().withColumn("__bad", F.lit(True)).unionByName(again.join(bad, KEY, "left_anti").withColumn("__bad", F.lit(False))), "asked")
    names = [F.col(f"`{c}`") for c in docs.columns]
    sifted = sieve(keyed(docs), asked, *KEY)
    near = sifted.where("__maybe").join(asked, KEY, "left")
    rest = near.where("__bad is null").select(*names)
    one = near.where("not __bad").dropDuplicates(KEY).select(*names)
    return sifted.where("not __maybe").select(*names).unionByName(rest).unionByName(one)


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(table(spark, sf_dir, "documents"))


ORACLE = rf"""
WITH RECURSIVE word AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents
), element AS MATERIALIZED (
  SELECT DISTINCT doc_id, array_to_string(w[i:i + {SIZE - 1}], ' ') AS e FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - {SIZE - 1}, least(len(w), 1)) + 1)) AS i FROM word)
), size AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM element GROUP BY doc_id),
pair AS (
  SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM element a JOIN element b ON a.e = b.e AND a.doc_id < b.doc_id GROUP BY 1, 2
), link AS MATERIALIZED (
  SELECT u, v FROM pair JOIN size x ON u = x.doc_id JOIN size y ON v = y.doc_id WHERE {THRESHOLD.denominator} * c >= {THRESHOLD.numerator} * (x.n + y.n - c)
), both_ways AS MATERIALIZED (SELECT u, v FROM link UNION ALL SELECT v, u FROM link),
reach AS (SELECT u AS a, u AS b FROM both_ways UNION SELECT a, v FROM reach JOIN both_ways ON b = u),
least AS (SELECT a, min(b) AS b FROM reach GROUP BY a)
SELECT d.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, coalesce(b, d.doc_id) AS component_id
FROM documents d LEFT JOIN size ON d.doc_id = size.doc_id LEFT JOIN least ON d.doc_id = a
"""
