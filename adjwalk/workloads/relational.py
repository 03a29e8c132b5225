"""Scans, sinks, joins, aggregates, windows, sets, functions, UDFs and SQL around the methods."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from adjwalk.functions import udfs
from adjwalk.operators import graph, measure, near, relational, units
from adjwalk.plans.mix import FOLLOW_BETA, SWAP_BETA
from adjwalk.registry import query
from adjwalk.sources import io
from adjwalk.workloads import measures
from adjwalk.workloads.common import (
    SQL_EVENTS, SQL_SENTENCES, SQL_SHOWN, UNIT, around, edges, event_flows, event_sequences, flows, seeds, sql_circle, sql_edges, sql_flow, sql_follow, sql_seeds, sql_swap,
    sql_z, table, with_,
)

_ORDERS = "SELECT o_orderkey, o_custkey, o_orderstatus, o_totalprice, o_orderdate, o_orderpriority FROM orders"


@query("scan_parquet", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem WHERE l_shipdate < TIMESTAMP '1996-01-01' GROUP BY ALL")
def scan_parquet(spark, sf_dir):
    items = table(spark, sf_dir, "lineitem").where(F.col("l_shipdate") < F.expr("timestamp_ntz'1996-01-01 00:00:00'"))
    return items.groupBy("l_returnflag", "l_linestatus").agg(F.count(F.lit(1)).alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


def _scan(kind):
    def run(spark, sf_dir):
        return io.round_trip(table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderstatus", "o_totalprice", "o_orderdate", "o_orderpriority"), kind)

    return run


for _kind in ("csv", "json", "orc"):
    query(f"scan_{_kind}", _ORDERS)(_scan(_kind))


@query("scan_text", "SELECT n_name AS value FROM nation")
def scan_text(spark, sf_dir):
    return io.round_trip(table(spark, sf_dir, "nation").select(F.col("n_name").alias("value")), "text")


@query("sink_roundtrip", with_(SQL_SENTENCES, sql_edges(1, 2), "SELECT * FROM edges WHERE gap = 2"))
def sink_roundtrip(spark, sf_dir):
    """Edges written by gap, one gap read again: a partition filter."""
    path = io.shared(spark, "edges")
    io.write_edges(edges(spark, sf_dir, (1, 2)), path)
    return io.read_edges(spark, path).where("gap = 2")


@query("sink_buckets", with_(SQL_SENTENCES, sql_edges(1), "SELECT a.src, a.dst AS via, b.dst, a.w * b.w AS w FROM edges a JOIN edges b ON a.dst = b.src WHERE a.w >= 50 AND b.w >= 50"))
def sink_buckets(spark, sf_dir):
    """Two-edge paths over two bucketed copies of the edge table: the join needs no exchange."""
    heavy = edges(spark, sf_dir).where("w >= 50")
    by_src = io.save_buckets(heavy, "adjwalk_by_src", "src")
    by_dst = io.save_buckets(heavy, "adjwalk_by_dst", "dst")
    a = by_dst.select("src", F.col("dst").alias("via"), F.col("w").alias("wa"))
    return a.join(by_src.select(F.col("src").alias("via"), "dst", F.col("w").alias("wb")), "via").select("src", "via", "dst", (F.col("wa") * F.col("wb")).alias("w"))


@query("pages_host", r"SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def pages_host(spark, sf_dir):
    host = F.coalesce(F.regexp_extract("url", r"^https?://([^/?#]+)", 1), F.lit(""))
    return table(spark, sf_dir, "pages").groupBy(host.alias("host")).agg(F.count(F.lit(1)).alias("n"))


@query("filter_labelled", "SELECT d.lang, count(*) AS n, sum(n_chars)::BIGINT AS chars FROM documents d JOIN labels l ON d.doc_id = l.doc_id WHERE quality = 1 AND toxic = 0 GROUP BY d.lang")
def filter_labelled(spark, sf_dir):
    """The rows whose label says 1: the noise ablation's corpus."""
    good = table(spark, sf_dir, "labels").where("quality = 1 and toxic = 0").select("doc_id")
    return table(spark, sf_dir, "documents").join(good, "doc_id").groupBy("lang").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))


@query("join_strategies", "SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def join_strategies(spark, sf_dir):
    """One join under three hints; the rows that all three give."""
    orders, customers = table(spark, sf_dir, "orders").select("o_custkey"), table(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment")
    found = None
    for hint in ("broadcast", "merge", "shuffle_hash"):
        part = orders.join(customers.hint(hint), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))
        found = part if found is None else found.intersect(part)
    return found


@query("join_semi", "SELECT c_custkey FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders WHERE o_totalprice > 200000)")
def join_semi(spark, sf_dir):
    dear = table(spark, sf_dir, "orders").where("o_totalprice > 200000").select(F.col("o_custkey").alias("c_custkey"))
    return table(spark, sf_dir, "customer").select("c_custkey").join(dear, "c_custkey", "left_semi")




def sql_language(lang: str) -> str:
    return f"(SELECT DISTINCT unnest(regexp_extract_all(lower(text), '{UNIT}')) AS unit FROM documents WHERE lang = '{lang}')"


def _language(spark, sf_dir, lang):
    return units.tokenize(table(spark, sf_dir, "documents").where(F.col("lang") == lang), "text").select(F.explode("units").alias("unit"))


@query("join_anti", f"SELECT unit FROM {sql_language('en')} WHERE unit NOT IN (SELECT unit FROM {sql_language('de')})")
def join_anti(spark, sf_dir):
    return _language(spark, sf_dir, "en").distinct().join(_language(spark, sf_dir, "de"), "unit", "left_anti")


@query("join_outer", f"SELECT coalesce(a.unit, b.unit) AS unit, a.unit IS NOT NULL AS en, b.unit IS NOT NULL AS fr FROM {sql_language('en')} a FULL JOIN {sql_language('fr')} b ON a.unit = b.unit")
def join_outer(spark, sf_dir):
    a = _language(spark, sf_dir, "en").distinct().withColumn("a", F.lit(True))
    b = _language(spark, sf_dir, "fr").distinct().withColumn("b", F.lit(True))
    return a.join(b, "unit", "full").select("unit", F.col("a").isNotNull().alias("en"), F.col("b").isNotNull().alias("fr"))


@query("join_null_safe", "SELECT count(*) AS n FROM nation a JOIN nation b ON nullif(a.n_regionkey, 0) IS NOT DISTINCT FROM nullif(b.n_regionkey, 0)")
def join_null_safe(spark, sf_dir):
    key = table(spark, sf_dir, "nation").select(F.expr("nullif(n_regionkey, 0)").alias("k"))
    return key.alias("a").join(key.alias("b"), F.expr("a.k <=> b.k")).agg(F.count(F.lit(1)).alias("n"))


@query("join_interval", "SELECT a.event_id, b.event_id AS event_id_r FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id < b.event_id AND abs(epoch_us(a.ts) - epoch_us(b.ts)) <= 3600000000")
def join_interval(spark, sf_dir):
    events = table(spark, sf_dir, "events").select("event_id", "user_id", "ts")
    return relational.interval_join(events, events, "user_id", "ts", 3600).where("event_id < event_id_r").select("event_id", "event_id_r")


@query(
    "join_asof",
    """SELECT p.event_id, coalesce((SELECT arg_max(v.event_id, v.ts) FROM events v WHERE v.event_type = 'view' AND v.user_id = p.user_id AND v.ts < p.ts), -1) AS event_id_before
    FROM events p WHERE p.event_type = 'purchase'""",
)
def join_asof(spark, sf_dir):
    """The last view before each purchase of a user; -1 where there is none."""
    events = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    buys, views = events.where("event_type = 'purchase'"), events.where("event_type = 'view'")
    return relational.as_of(buys, views, "user_id", "ts", "event_id").select("event_id", F.coalesce("event_id_before", F.lit(-1)).alias("event_id_before"))


_AGG = "SELECT lang, source, {}count(*) AS n, CAST(sum(n_chars) AS BIGINT) AS chars FROM documents GROUP BY {}"


@query("agg_rollup", _AGG.format("", "ROLLUP (lang, source)"))
def agg_rollup(spark, sf_dir):
    return table(spark, sf_dir, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))


@query("agg_cube", _AGG.format("", "CUBE (lang, source)"))
def agg_cube(spark, sf_dir):
    return table(spark, sf_dir, "documents").cube("lang", "source").agg(F.count(F.lit(1)).alias("n"), F.sum("n_chars").alias("chars"))


@query("agg_gsets", _AGG.format("", "GROUPING SETS ((lang), (source), ())"))
def agg_gsets(spark, sf_dir):
    return spark.sql("SELECT lang, source, count(*) AS n, sum(n_chars) AS chars FROM {docs} GROUP BY GROUPING SETS ((lang), (source), ())", docs=table(spark, sf_dir, "documents"))


@query("agg_distinct", "SELECT o_orderpriority, count(DISTINCT o_custkey) AS customers FROM orders GROUP BY o_orderpriority")
def agg_distinct(spark, sf_dir):
    return table(spark, sf_dir, "orders").groupBy("o_orderpriority").agg(F.count_distinct("o_custkey").alias("customers"))


@query("agg_approx_distinct", "SELECT o_orderpriority, true AS near FROM orders GROUP BY o_orderpriority")
def agg_approx_distinct(spark, sf_dir):
    """Whether the sketch is within 10 % of the exact count."""
    both = table(spark, sf_dir, "orders").groupBy("o_orderpriority").agg(F.approx_count_distinct("o_custkey", 0.02).alias("a"), F.count_distinct("o_custkey").alias("b"))
    return both.select("o_orderpriority", (F.abs(F.col("a") / F.col("b") - 1) <= 0.1).alias("near"))


_TYPES = ("click", "error", "purchase", "signup", "view")


@query("agg_pivot", "SELECT user_id, " + ", ".join(f"nullif(count(*) FILTER (event_type = '{t}'), 0) AS {t}" for t in _TYPES) + " FROM events GROUP BY user_id")
def agg_pivot(spark, sf_dir):
    return table(spark, sf_dir, "events").groupBy("user_id").pivot("event_type", list(_TYPES)).count()


_RANKS = "OVER (PARTITION BY o_orderpriority ORDER BY round(o_totalprice), o_orderkey)"


@query("win_rank", f"SELECT o_orderkey, CAST(row_number() {_RANKS} AS INTEGER) AS rn, CAST(rank() {_RANKS.replace(', o_orderkey', '')} AS INTEGER) AS rk, CAST(dense_rank() {_RANKS.replace(', o_orderkey', '')} AS INTEGER) AS dr, round(percent_rank() {_RANKS}, 9) AS pr, CAST(ntile(4) {_RANKS} AS INTEGER) AS q FROM orders")
def win_rank(spark, sf_dir):
    w = Window.partitionBy("o_orderpriority").orderBy(F.round("o_totalprice"), "o_orderkey")
    ties = Window.partitionBy("o_orderpriority").orderBy(F.round("o_totalprice"))
    return table(spark, sf_dir, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(ties).alias("rk"), F.dense_rank().over(ties).alias("dr"), F.round(F.percent_rank().over(w), 9).alias("pr"), F.ntile(4).over(w).alias("q"))


@query("win_leadlag", "SELECT event_id, lag(event_type) OVER w AS before, lead(event_type, 2) OVER w AS after_next FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_leadlag(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return table(spark, sf_dir, "events").select("event_id", F.lag("event_type").over(w).alias("before"), F.lead("event_type", 2).over(w).alias("after_next"))


@query(
    "win_frames",
    """SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS last3,
    count(*) OVER (PARTITION BY user_id ORDER BY epoch_us(ts) RANGE BETWEEN 86400000000 PRECEDING AND CURRENT ROW) AS last_day,
    round(row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) / count(*) OVER (PARTITION BY user_id), 9) AS share FROM events""",
)
def win_frames(spark, sf_dir):
    rows = Window.partitionBy("user_id").orderBy("ts", "event_id")
    day = Window.partitionBy("user_id").orderBy(F.unix_micros(F.col("ts").cast("timestamp"))).rangeBetween(-86_400_000_000, 0)
    one = F.count(F.lit(1))
    return table(spark, sf_dir, "events").select(
        "event_id", one.over(rows.rowsBetween(-2, 0)).alias("last3"), one.over(day).alias("last_day"), F.round(F.row_number().over(rows) / one.over(Window.partitionBy("user_id")), 9).alias("share")
    )


@query("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")
def topk_global(spark, sf_dir):
    return table(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(25).select("o_orderkey", "o_totalprice")


@query("topk_group", "SELECT o_custkey, o_orderkey, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 2")
def topk_group(spark, sf_dir):
    w = Window.partitionBy("o_custkey").orderBy(F.desc("o_totalprice"), "o_orderkey")
    return table(spark, sf_dir, "orders").withColumn("rank", F.row_number().over(w)).where("rank <= 2").select("o_custkey", "o_orderkey", "rank")


@query("set_union", f"SELECT unit FROM {sql_language('es')} UNION SELECT unit FROM {sql_language('fr')}")
def set_union(spark, sf_dir):
    return _language(spark, sf_dir, "es").unionByName(_language(spark, sf_dir, "fr")).distinct()


@query("set_intersect", f"SELECT unit FROM {sql_language('es')} INTERSECT SELECT unit FROM {sql_language('fr')}")
def set_intersect(spark, sf_dir):
    return _language(spark, sf_dir, "es").intersect(_language(spark, sf_dir, "fr"))


@query("set_except", f"SELECT unit FROM {sql_language('es')} EXCEPT SELECT unit FROM {sql_language('fr')}")
def set_except(spark, sf_dir):
    return _language(spark, sf_dir, "es").distinct().exceptAll(_language(spark, sf_dir, "fr").distinct())


@query("set_bags", "SELECT n_regionkey, 'except' AS op FROM (SELECT n_regionkey FROM nation EXCEPT ALL SELECT r_regionkey FROM region) UNION ALL SELECT n_regionkey, 'intersect' FROM (SELECT n_regionkey FROM nation INTERSECT ALL SELECT r_regionkey FROM region)")
def set_bags(spark, sf_dir):
    a, b = table(spark, sf_dir, "nation").select("n_regionkey"), table(spark, sf_dir, "region").select(F.col("r_regionkey").alias("n_regionkey"))
    return a.exceptAll(b).withColumn("op", F.lit("except")).unionByName(a.intersectAll(b).withColumn("op", F.lit("intersect")))


@query(
    "fn_string",
    """SELECT c_custkey, lower(c_name) AS low, CAST(length(c_name) AS INTEGER) AS n, regexp_replace(c_name, '[0-9]+', '#') AS masked, split_part(c_name, '#', 2) AS tail, concat_ws('/', c_mktsegment, c_name) AS both,
    translate(c_mktsegment, 'AEIOU', 'aeiou') AS vowels, CAST(levenshtein(c_mktsegment, 'BUILDING') AS INTEGER) AS distance, md5(c_name) AS digest FROM customer""",
)
def fn_string(spark, sf_dir):
    return table(spark, sf_dir, "customer").select(
        "c_custkey", F.lower("c_name").alias("low"), F.length("c_name").alias("n"), F.regexp_replace("c_name", "[0-9]+", "#").alias("masked"), F.split_part("c_name", F.lit("#"), F.lit(2)).alias("tail"),
        F.concat_ws("/", "c_mktsegment", "c_name").alias("both"), F.translate("c_mktsegment", "AEIOU", "aeiou").alias("vowels"), F.levenshtein("c_mktsegment", F.lit("BUILDING")).alias("distance"), F.md5("c_name").alias("digest"),
    )


@query(
    "fn_date",
    "SELECT o_orderkey, CAST(year(o_orderdate) AS INTEGER) AS y, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS month, CAST(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days, CAST(epoch(o_orderdate) AS BIGINT) AS unix FROM orders",
)
def fn_date(spark, sf_dir):
    at = F.col("o_orderdate")
    return table(spark, sf_dir, "orders").select(
        "o_orderkey", F.year(at).alias("y"), F.date_trunc("month", at).cast("timestamp_ntz").alias("month"), F.datediff(at.cast("date"), F.lit("1992-01-01").cast("date")).alias("days"), F.unix_seconds(at.cast("timestamp")).alias("unix")
    )


@query("fn_math", "SELECT s_suppkey, round(ln(abs(s_acctbal) + 1), 9) AS l, round(exp(s_nationkey / 10.0), 6) AS e, round(pow(s_nationkey, 1.5), 6) AS p, round(sqrt(abs(s_acctbal)), 9) AS r FROM supplier")
def fn_math(spark, sf_dir):
    money, n = F.abs("s_acctbal"), F.col("s_nationkey")
    return table(spark, sf_dir, "supplier").select("s_suppkey", F.round(F.ln(money + 1), 9).alias("l"), F.round(F.exp(n / 10.0), 6).alias("e"), F.round(F.pow(n, F.lit(1.5)), 6).alias("p"), F.round(F.sqrt(money), 9).alias("r"))


@query(
    "fn_array",
    with_(
        SQL_EVENTS,
        "SELECT doc_id AS user_id, array_to_string(list_filter(u, lambda x: x <> 'error'), ' ') AS clean, CAST(list_sum(list_transform(u, lambda x: length(x))) AS BIGINT) AS letters, array_to_string(u[1:3], ' ') AS first3, array_to_string(list_sort(list_distinct(u)), ' ') AS kinds FROM seq",
    ),
)
def fn_array(spark, sf_dir):
    u = F.col("units")
    return event_sequences(spark, sf_dir).select(
        "user_id",
        F.array_join(F.filter(u, lambda x: x != "error"), " ").alias("clean"),
        F.aggregate(F.transform(u, lambda x: F.length(x).cast("long")), F.lit(0).cast("long"), lambda a, b: a + b).alias("letters"),
        F.array_join(F.slice(u, 1, 3), " ").alias("first3"),
        F.array_join(F.array_sort(F.array_distinct(u)), " ").alias("kinds"),
    )


@query("fn_map", with_(SQL_EVENTS, sql_edges(1), "SELECT src, string_agg(dst || '=' || w, ',' ORDER BY dst) AS neighbours FROM edges GROUP BY src"))
def fn_map(spark, sf_dir):
    """Neighbour maps of a small graph."""
    g = graph.build(event_sequences(spark, sf_dir), (1,))
    maps = g.groupBy("src").agg(F.map_from_entries(F.collect_list(F.struct("dst", "w"))).alias("m"))
    text = F.array_join(F.transform(F.array_sort(F.map_entries("m")), lambda e: F.concat(e["key"], F.lit("="), e["value"].cast("string"))), ",")
    return maps.select("src", text.alias("neighbours"))


@query("fn_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def fn_json(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.from_json("props", "k bigint")["k"].alias("k"))


@query("vec_cosine", "SELECT a.vec_id, round(list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 9) AS cosine FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def vec_cosine(spark, sf_dir):
    """The cosine of given pairs: each vector and the next."""
    rows = table(spark, sf_dir, "embeddings").select("vec_id", F.transform("embedding", lambda x: x.cast("double")).alias("x"))
    pairs = rows.join(rows.select((F.col("vec_id") - 1).alias("vec_id"), F.col("x").alias("y")), "vec_id")
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda p, q: p * q), F.lit(0.0), lambda s, v: s + v)
    return pairs.select("vec_id", F.round(dot("x", "y") / F.sqrt(dot("x", "x") * dot("y", "y")), 9).alias("cosine"))


@query(
    "udf_stem",
    "SELECT s AS unit, count(*) AS n FROM (SELECT regexp_replace(unit, '^(.{3,}?)(ing|ion|ed|es|s)$', '\\1') AS s FROM (SELECT unnest(regexp_extract_all(lower(text), '[\\p{L}\\p{N}]+')) AS unit FROM benchmark)) GROUP BY s",
)
def udf_stem(spark, sf_dir):
    words = units.tokenize(table(spark, sf_dir, "benchmark"), "text").select(F.explode("units").alias("unit"))
    return words.groupBy(udfs.stem("unit").alias("unit")).agg(F.count(F.lit(1)).alias("n"))


@query("udtf_gap_pairs", with_(SQL_EVENTS, sql_edges(1, 2, 3), "SELECT * FROM edges"))
def udtf_gap_pairs(spark, sf_dir):
    """The table function on event sequences; the built-in explode is the default path."""
    spark.udtf.register("gap_pairs", udfs.GapPairs)
    found = spark.sql("SELECT p.gap, p.src, p.dst FROM {seqs} s, LATERAL gap_pairs(s.units, 3) p", seqs=event_sequences(spark, sf_dir))
    return found.groupBy("gap", "src", "dst").agg(F.count(F.lit(1)).alias("w"))


@query("udaf_ap", with_(*measures.SQL_RANKED, "SELECT target, round(sum(CASE WHEN h = 1 THEN so_far / r ELSE 0.0 END) / 10, 6) AS ap FROM hits GROUP BY target"))
def udaf_ap(spark, sf_dir):
    ranked, known, _ = measures.planted_ranking(spark, sf_dir)
    marked = measure.judged(ranked, known)
    return marked.groupBy("target").agg(udfs.average_precision("rank", F.col("hit").cast("double")).alias("ap")).select("target", F.round("ap", 6).alias("ap"))


@query("grouped_matrix", with_(SQL_EVENTS, sql_edges(1, 2), sql_flow(), "SELECT a.gap, a.src AS seed, b.dst AS node, round(sum(a.pf * b.pf), 9) AS p FROM flow a JOIN flow b ON a.gap = b.gap AND a.dst = b.src GROUP BY a.gap, a.src, b.dst"))
def grouped_matrix(spark, sf_dir):
    return udfs.exact_follow(event_flows(spark, sf_dir, (1, 2))).select("gap", "seed", "node", F.round("p", 9).alias("p"))


@query("sql_swap", with_(SQL_SENTENCES, sql_edges(1, 2), sql_flow(), sql_seeds(10), sql_circle(), sql_swap(SWAP_BETA), SQL_SHOWN))
def sql_swap_text(spark, sf_dir):
    """The swap score as SQL over the view of the contexts that the seeds share with other units."""
    return spark.sql(
        """
        WITH c AS (SELECT gap, i, j, sum(CASE WHEN right THEN wi * w / near_in END) AS r, count_if(right) AS nr, sum(CASE WHEN NOT right THEN wi * w / near_out END) AS l, count_if(NOT right) AS nl,
                          first(out_i) AS oi, first(out_j) AS oj, first(in_i) AS ii, first(in_j) AS ij
                   FROM {shared} GROUP BY gap, i, j),
             s AS (SELECT i AS target, j AS associate, sum(CASE gap WHEN 1 THEN :b1 ELSE :b2 END * pow(r * l, 2) / (CAST(oi AS DOUBLE) * oj * ii * ij) / (CAST(nr AS DOUBLE) * nl)) AS score
                   FROM c WHERE nr > 0 AND nl > 0 GROUP BY i, j)
        SELECT target, associate, round(ln(score), 6) AS ln_score FROM s WHERE score > 0""",
        args={"b1": SWAP_BETA[1], "b2": SWAP_BETA[2]},
        shared=near.contexts(*around(spark, sf_dir, (1, 2), 10)),
    )


@query("sql_follow", with_(SQL_SENTENCES, sql_edges(1, 2, 3), sql_flow(), sql_seeds(10), sql_z({1: 1.0}), sql_follow(FOLLOW_BETA), SQL_SHOWN))
def sql_follow_text(spark, sf_dir):
    """The one-step follow score as SQL."""
    return spark.sql(
        """
        WITH z AS (SELECT gap, src, dst, p_fwd * p_bwd AS z FROM {flow} WHERE src IN (SELECT unit FROM {seeds})),
             v AS (SELECT gap, src, dst, z / sum(z) OVER (PARTITION BY gap, src) AS v FROM z)
        SELECT src AS target, dst AS associate, round(ln(sum(v * element_at(map(1, :b1, 2, :b2, 3, :b3), gap))), 6) AS ln_score FROM v GROUP BY src, dst""",
        args={"b1": FOLLOW_BETA[1], "b2": FOLLOW_BETA[2], "b3": FOLLOW_BETA[3]},
        flow=flows(spark, sf_dir, (1, 2, 3)),
        seeds=seeds(spark, sf_dir, 10),
    )
