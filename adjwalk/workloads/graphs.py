"""Units, sequences, vocabularies and gap graphs of the given tables."""

from __future__ import annotations

from pyspark.sql import functions as F

from adjwalk.operators import graph, sequences, transition, units, vocab
from adjwalk.registry import query
from adjwalk.workloads.common import SQL_EVENTS, SQL_SENTENCES, UNIT, edges, event_sequences, seeds, sentences, sql_edges, sql_flow, sql_seeds, table, with_

INNER = r"[\p{L}\p{N}]+(?:[''’-][\p{L}\p{N}]+)*"


@query(
    "tok_documents",
    rf"""SELECT doc_id, CAST(len(u) AS BIGINT) AS n_units, CAST(len(v) AS BIGINT) AS n_inner, md5(array_to_string(u, ' ')) AS units, md5(array_to_string(v, ' ')) AS inner_units
    FROM (SELECT doc_id, regexp_extract_all(lower(text), '{UNIT}') AS u, regexp_extract_all(text, '{INNER}') AS v FROM documents)""",
)
def tok_documents(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    plain = units.tokenize(docs, "text").withColumnRenamed("units", "u")
    both = units.tokenize(plain, "text", lower=False, inner_punct=True)
    line = lambda c: F.md5(F.array_join(c, " "))
    return both.select("doc_id", F.size("u").cast("long").alias("n_units"), F.size("units").cast("long").alias("n_inner"), line("u").alias("units"), line("units").alias("inner_units"))


_LISTED = "SELECT doc_id, CAST(sid AS INTEGER) AS sid, CAST(len(u) AS BIGINT) AS n_units, md5(array_to_string(u, ' ')) AS units FROM seq"


def _listed(seqs):
    return seqs.select("doc_id", "sid", F.size("units").cast("long").alias("n_units"), F.md5(F.array_join("units", " ")).alias("units"))


@query("seq_sentences", with_(SQL_SENTENCES, _LISTED))
def seq_sentences(spark, sf_dir):
    return _listed(sentences(spark, sf_dir))


@query("seq_lines", with_(SQL_SENTENCES.replace(r"[.!?\n]+", r"\n+"), _LISTED))
def seq_lines(spark, sf_dir):
    return _listed(sequences.from_text(table(spark, sf_dir, "documents"), "doc_id", by="paragraph"))


@query("seq_documents", with_(f"seq AS (SELECT doc_id, 0 AS sid, u FROM (SELECT doc_id, regexp_extract_all(lower(text), '{UNIT}') AS u FROM documents) WHERE len(u) > 0)", _LISTED))
def seq_documents(spark, sf_dir):
    return _listed(sequences.from_text(table(spark, sf_dir, "documents"), "doc_id", by="document"))


@query("seq_events", with_(SQL_EVENTS, "SELECT doc_id AS user_id, array_to_string(u, ' ') AS units FROM seq"))
def seq_events(spark, sf_dir):
    return event_sequences(spark, sf_dir).select("user_id", F.array_join("units", " ").alias("units"))


@query("graph_from_rows", with_(SQL_EVENTS, sql_edges(1, 2, 3), "SELECT * FROM edges"))
def graph_from_rows(spark, sf_dir):
    """Gap graphs of events by windows; the SQL builds the sequences."""
    pairs = graph.pairs_from_rows(table(spark, sf_dir, "events"), ["user_id"], ["ts", "event_id"], "event_type", (1, 2, 3))
    return pairs.groupBy("gap", "src", "dst").agg(F.count(F.lit(1)).alias("w"))


SQL_BRANDS = """seq AS MATERIALIZED (
  SELECT o_custkey AS doc_id, list(p_brand ORDER BY o_orderdate, o_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice) AS u
  FROM orders JOIN lineitem ON o_orderkey = l_orderkey JOIN part ON l_partkey = p_partkey GROUP BY o_custkey
)"""


def brand_sequences(spark, sf_dir):
    orders = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderdate")
    items = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice")
    brands = table(spark, sf_dir, "part").select("p_partkey", "p_brand")
    rows = items.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(brands, F.col("l_partkey") == F.col("p_partkey"))
    return sequences.from_rows(rows, ["o_custkey"], ["o_orderdate", "o_orderkey", "l_linenumber", "l_partkey", "l_suppkey", "l_shipdate", "l_extendedprice"], "p_brand")


@query("seq_orders", with_(SQL_BRANDS, "SELECT doc_id AS o_custkey, CAST(len(u) AS BIGINT) AS n_units, md5(array_to_string(u, ' ')) AS units FROM seq"))
def seq_orders(spark, sf_dir):
    return brand_sequences(spark, sf_dir).select("o_custkey", F.size("units").cast("long").alias("n_units"), F.md5(F.array_join("units", " ")).alias("units"))


_CANDIDATES = "SELECT src AS first, dst AS second, w AS n FROM edges WHERE w >= 20"


@query("unit_phrases", with_(SQL_SENTENCES, sql_edges(1), _CANDIDATES))
def unit_phrases(spark, sf_dir):
    return units.phrase_candidates(sentences(spark, sf_dir), 20)


@query(
    "unit_phrases_merged",
    with_(
        SQL_SENTENCES,
        sql_edges(1),
        "frequent AS (SELECT src, dst FROM edges WHERE w >= 20)",
        "tok AS (SELECT doc_id, sid, i AS pos, u[i] AS unit, u[i + 1] AS nxt FROM (SELECT doc_id, sid, u, unnest(range(1, len(u) + 1)) AS i FROM seq))",
        "hit AS (SELECT tok.*, frequent.src IS NOT NULL AS h FROM tok LEFT JOIN frequent ON unit = src AND nxt = dst)",
        "run AS (SELECT *, sum(CASE WHEN h THEN 0 ELSE 1 END) OVER (PARTITION BY doc_id, sid ORDER BY pos) AS g FROM hit)",
        "head AS (SELECT *, h AND row_number() OVER (PARTITION BY doc_id, sid, g, h ORDER BY pos) % 2 = 1 AS merged FROM run)",
        "kept AS (SELECT *, coalesce(lag(merged) OVER (PARTITION BY doc_id, sid ORDER BY pos), false) AS gone FROM head)",
        "SELECT doc_id, CAST(sid AS INTEGER) AS sid, md5(string_agg(CASE WHEN merged THEN unit || '_' || nxt ELSE unit END, ' ' ORDER BY pos)) AS units FROM kept WHERE NOT gone GROUP BY doc_id, sid",
    ),
)
def unit_phrases_merged(spark, sf_dir):
    merged = units.phrases(sentences(spark, sf_dir), 20, "doc_id", "sid")
    return merged.select("doc_id", "sid", F.md5(F.array_join("units", " ")).alias("units"))


_GAZETTEER = [("the", "ARTICLE_EN"), ("der", "ARTICLE_DE"), ("die", "ARTICLE_DE"), ("la", "ARTICLE_ROMANCE"), ("le", "ARTICLE_ROMANCE")]


@query(
    "unit_entities",
    with_(
        SQL_SENTENCES,
        "gaz(unit, entity) AS (VALUES " + ", ".join(f"('{a}', '{b}')" for a, b in _GAZETTEER) + ")",
        "SELECT coalesce(entity, t.unit) AS unit, count(*) AS n FROM (SELECT unnest(u) AS unit FROM seq) t LEFT JOIN gaz ON t.unit = gaz.unit GROUP BY 1",
    ),
)
def unit_entities(spark, sf_dir):
    gazetteer = spark.createDataFrame(_GAZETTEER, "unit string, entity string")
    tokens = units.explode(sentences(spark, sf_dir), "doc_id", "sid")
    return units.entities(tokens, F.broadcast(gazetteer)).groupBy("unit").agg(F.count(F.lit(1)).alias("n"))


SQL_VOCAB = "vocab AS (SELECT unit, count(*) AS n_occ, count(DISTINCT (doc_id, sid)) AS n_seq FROM (SELECT doc_id, sid, unnest(u) AS unit FROM seq) GROUP BY unit)"


def vocabulary(spark, sf_dir):
    return vocab.build(units.explode(sentences(spark, sf_dir), "doc_id", "sid"), "doc_id", "sid")


@query("vocab_counts", with_(SQL_SENTENCES, SQL_VOCAB, "SELECT * FROM vocab"))
def vocab_counts(spark, sf_dir):
    return vocabulary(spark, sf_dir)


@query("vocab_estimate", with_(SQL_SENTENCES, SQL_VOCAB, "SELECT count(*) AS n_units, true AS within_5_percent FROM vocab"))
def vocab_estimate(spark, sf_dir):
    """The exact number, and whether the sketch comes within 5 % of it."""
    tokens = units.explode(sentences(spark, sf_dir), "doc_id", "sid")
    both = vocab.estimate(tokens, 0.01).withColumnRenamed("n_units", "about").crossJoin(tokens.agg(F.count_distinct("unit").alias("n_units")))
    return both.select("n_units", (F.abs(F.col("about") / F.col("n_units") - 1) <= 0.05).alias("within_5_percent"))


@query("encode_roundtrip", with_(SQL_SENTENCES, sql_edges(1), SQL_VOCAB, "SELECT src, dst, w, true AS dense FROM edges"))
def encode_roundtrip(spark, sf_dir):
    """Edges through ids and back; dense: ids run from 0 to the number of units less 1."""
    numbered = vocab.number(vocabulary(spark, sf_dir).select("unit"))
    coded = vocab.encode(edges(spark, sf_dir), numbered)
    dense = numbered.agg((F.max("unit_id") == F.count(F.lit(1)) - 1).alias("a"), (F.count_distinct("unit_id") == F.count(F.lit(1))).alias("b"))
    return vocab.decode(coded, numbered, "src", "dst").crossJoin(F.broadcast(dense)).select("src", "dst", "w", (F.col("a") & F.col("b")).alias("dense"))


_NEEDLE = ("of", "the")


@query("subseq_contains", with_(SQL_SENTENCES, "SELECT doc_id, count(*) AS n FROM seq WHERE list_contains(list_transform(range(1, len(u)), lambda i: u[i] = 'of' AND u[i + 1] = 'the'), true) GROUP BY doc_id"))
def subseq_contains(spark, sf_dir):
    needle = F.array(*[F.lit(x) for x in _NEEDLE])
    return sentences(spark, sf_dir).where(sequences.contains(F.col("units"), needle)).groupBy("doc_id").agg(F.count(F.lit(1)).alias("n"))


@query("subseq_offsets", with_(SQL_SENTENCES, "SELECT doc_id, CAST(sid AS INTEGER) AS sid, CAST(i AS INTEGER) AS at FROM (SELECT doc_id, sid, u, unnest(range(1, len(u))) AS i FROM seq) WHERE u[i] = 'of' AND u[i + 1] = 'the'"))
def subseq_offsets(spark, sf_dir):
    needle = F.array(*[F.lit(x) for x in _NEEDLE])
    return sentences(spark, sf_dir).select("doc_id", "sid", F.explode(sequences.occurrences(F.col("units"), needle)).alias("at"))


@query("graph_gap1", with_(SQL_SENTENCES, sql_edges(1), "SELECT * FROM edges"))
def graph_gap1(spark, sf_dir):
    return edges(spark, sf_dir)


@query("graph_gap123", with_(SQL_SENTENCES, sql_edges(1, 2, 3), "SELECT * FROM edges"))
def graph_gap123(spark, sf_dir):
    return edges(spark, sf_dir, (1, 2, 3))


@query(
    "graph_weight_modes",
    with_(
        SQL_SENTENCES,
        "p AS (SELECT gap, u[i] AS src, u[i + gap] AS dst, CASE WHEN gap = 1 THEN '' ELSE u[i + 1] END AS filler, doc_id, sid FROM (SELECT doc_id, sid, u, gap, unnest(range(1, len(u) - gap + 1)) AS i FROM seq, (VALUES (1), (2)) g(gap)))",
        "SELECT CAST(gap AS INTEGER) AS gap, src, dst, count(*) AS occurrences, count(DISTINCT filler) AS distinct_fillers, count(DISTINCT (doc_id, sid)) AS sequence_freq FROM p GROUP BY gap, src, dst",
    ),
)
def graph_weight_modes(spark, sf_dir):
    seqs = sentences(spark, sf_dir)
    found = None
    for mode in ("occurrences", "distinct_fillers", "sequence_freq"):
        part = graph.build(seqs, (1, 2), mode, "doc_id", "sid").withColumnRenamed("w", mode)
        found = part if found is None else found.join(part, ["gap", "src", "dst"])
    return found


def _even(spark, sf_dir, even: bool):
    docs = table(spark, sf_dir, "documents").where((F.col("doc_id") % 2 == 0) == even)
    return graph.build(sequences.from_text(docs, "doc_id"), (1, 2))


@query("graph_update", with_(SQL_SENTENCES, sql_edges(1, 2), "SELECT * FROM edges"))
def graph_update(spark, sf_dir):
    """Two halves of the corpus counted apart and merged: the graph of the whole."""
    return graph.merge(_even(spark, sf_dir, True), _even(spark, sf_dir, False))


@query("graph_retract", with_(SQL_SENTENCES.replace("FROM documents", "FROM documents WHERE doc_id % 2 = 0"), sql_edges(1, 2), "SELECT * FROM edges"))
def graph_retract(spark, sf_dir):
    """The whole less its odd half: the graph of the even half."""
    return graph.retract(edges(spark, sf_dir, (1, 2)), _even(spark, sf_dir, False))


@query(
    "graph_masses",
    with_(
        SQL_SENTENCES,
        sql_edges(1, 2),
        """SELECT gap, unit, CAST(sum(o) AS BIGINT) AS out_w, CAST(sum(od) AS BIGINT) AS out_degree, CAST(sum(i) AS BIGINT) AS in_w, CAST(sum(id) AS BIGINT) AS in_degree FROM (
           SELECT gap, src AS unit, w AS o, 1 AS od, 0 AS i, 0 AS id FROM edges UNION ALL SELECT gap, dst, 0, 0, w, 1 FROM edges) GROUP BY gap, unit""",
    ),
)
def graph_masses(spark, sf_dir):
    return graph.masses(edges(spark, sf_dir, (1, 2)))


@query(
    "graph_transpose",
    with_(SQL_SENTENCES.replace("SELECT doc_id, sid, u FROM (", "SELECT doc_id, sid, list_reverse(u) AS u FROM ("), sql_edges(1), "SELECT * FROM edges"),
)
def graph_transpose(spark, sf_dir):
    """The transposed graph; the SQL builds it from reversed sequences."""
    return graph.transpose(edges(spark, sf_dir))


@query(
    "graph_ego",
    with_(
        SQL_SENTENCES,
        sql_edges(1),
        sql_seeds(5),
        "near AS (SELECT unit FROM seeds UNION SELECT dst FROM edges WHERE src IN (SELECT unit FROM seeds) UNION SELECT src FROM edges WHERE dst IN (SELECT unit FROM seeds))",
        "SELECT * FROM edges WHERE src IN (SELECT unit FROM near) AND dst IN (SELECT unit FROM near)",
    ),
)
def graph_ego(spark, sf_dir):
    return graph.ego(edges(spark, sf_dir), seeds(spark, sf_dir, 5))


_R = lambda c: f"round({c}, 9)"


@query("flow_forward", with_(SQL_SENTENCES, sql_edges(1, 2), sql_flow(), f"SELECT gap, src, dst, {_R('pf')} AS p FROM flow"))
def flow_forward(spark, sf_dir):
    return transition.flow(edges(spark, sf_dir, (1, 2))).select("gap", "src", "dst", F.round("p_fwd", 9).alias("p"))


@query("flow_backward", with_(SQL_SENTENCES, sql_edges(1, 2), sql_flow(), f"SELECT gap, dst AS src, src AS dst, {_R('pb')} AS p FROM flow"))
def flow_backward(spark, sf_dir):
    return transition.flow(edges(spark, sf_dir, (1, 2))).select("gap", F.col("dst").alias("src"), F.col("src").alias("dst"), F.round("p_bwd", 9).alias("p"))


@query(
    "flow_uniform",
    with_(SQL_SENTENCES, sql_edges(1), "flat AS (SELECT gap, src, dst, 1 AS w FROM edges)", sql_flow("flat"), f"SELECT gap, src, dst, {_R('pf')} AS p_fwd, {_R('pb')} AS p_bwd FROM flow"),
)
def flow_uniform(spark, sf_dir):
    return transition.flow(edges(spark, sf_dir), norm="uniform").select("gap", "src", "dst", F.round("p_fwd", 9).alias("p_fwd"), F.round("p_bwd", 9).alias("p_bwd"))


@query(
    "flow_power",
    with_(SQL_SENTENCES, sql_edges(1), "flat AS (SELECT gap, src, dst, sqrt(w) AS w FROM edges)", sql_flow("flat"), f"SELECT gap, src, dst, {_R('pf')} AS p_fwd, {_R('pb')} AS p_bwd FROM flow"),
)
def flow_power(spark, sf_dir):
    return transition.flow(edges(spark, sf_dir), norm="power", gamma=0.5).select("gap", "src", "dst", F.round("p_fwd", 9).alias("p_fwd"), F.round("p_bwd", 9).alias("p_bwd"))


@query("flow_entropy", with_(SQL_SENTENCES, sql_edges(1), sql_flow(), "SELECT gap, src, round(-sum(pf * ln(pf)) + 0.0, 6) + 0.0 AS entropy FROM flow GROUP BY gap, src"))
def flow_entropy(spark, sf_dir):
    return transition.entropy(transition.flow(edges(spark, sf_dir))).select("gap", "src", (F.round(F.col("entropy") + 0.0, 6) + 0.0).alias("entropy"))
