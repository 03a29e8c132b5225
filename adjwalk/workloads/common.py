"""Inputs that many workloads share, and the SQL text of the same steps."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from adjwalk.operators import graph, near, sequences, transition
from adjwalk.sources.io import stored


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def sentences(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(doc_id, sid, units) of all documents."""
    return sequences.from_text(table(spark, sf_dir, "documents").select("doc_id", "text"), "doc_id")


def edges(spark: SparkSession, sf_dir: str, gaps: Sequence[int] = (1,)) -> DataFrame:
    return graph.build(sentences(spark, sf_dir), gaps)


def flows(spark: SparkSession, sf_dir: str, gaps: Sequence[int] = (1,)) -> DataFrame:
    return transition.flow(edges(spark, sf_dir, gaps))


def counts(seqs: DataFrame) -> DataFrame:
    """(unit, n_occ)."""
    return seqs.select(F.explode("units").alias("unit")).groupBy("unit").agg(F.count(F.lit(1)).alias("n_occ"))


def seeds(spark: SparkSession, sf_dir: str, n: int, low: int = 50, high: int = 2000) -> DataFrame:
    """n query words of middling frequency in hash order: (unit)."""
    return middling(counts(sentences(spark, sf_dir)), n, low, high)


def middling(vocab: DataFrame, n: int, low: int = 50, high: int = 2000) -> DataFrame:
    return vocab.where(F.col("n_occ").between(low, high)).orderBy(F.md5("unit"), "unit").limit(n).select("unit")


def prepared(spark: SparkSession, sf_dir: str, gaps: Sequence[int], n: int, low: int = 50, high: int = 2000) -> tuple[DataFrame, DataFrame]:
    """(flows, seeds) of all documents: texts are read into units once, and all scores start from the stored flow."""
    seqs = stored(sentences(spark, sf_dir), "sequences")
    f = stored(transition.flow(graph.build(seqs, gaps)), "flows")
    return f, stored(middling(counts(seqs), n, low, high), "seeds")


def around(spark: SparkSession, sf_dir: str, gaps: Sequence[int], n: int, low: int = 50, high: int = 2000) -> tuple[DataFrame, DataFrame, DataFrame, Sequence[int]]:
    """(sequences, masses, seeds, gaps) of all documents for the scores of `near`: texts are read into units once."""
    seqs = stored(sentences(spark, sf_dir).select("units"), "sequences")
    vocab = stored(near.masses(seqs, gaps), "masses")
    return seqs, vocab, stored(middling(vocab, n, low, high), "seeds"), gaps


def event_sequences(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sequences.from_rows(table(spark, sf_dir, "events"), ["user_id"], ["ts", "event_id"], "event_type")


def event_flows(spark: SparkSession, sf_dir: str, gaps: Sequence[int] = (1,)) -> DataFrame:
    return transition.flow(graph.build(event_sequences(spark, sf_dir), gaps))


def shown(scores: DataFrame) -> DataFrame:
    """(target, associate, ln_score): scores as any engine prints them."""
    return scores.where("score > 0").select("target", "associate", F.round(F.ln("score"), 6).alias("ln_score"))


def listed(ranked: DataFrame) -> DataFrame:
    return ranked.select("target", "rank", "associate", "ln_score")


UNIT = r"[\p{L}\p{N}]+"
SQL_SENTENCES = rf"""
seq AS MATERIALIZED (
  SELECT doc_id, sid, u FROM (
    SELECT doc_id, sid, regexp_extract_all(lower(s), '{UNIT}') AS u FROM (
      SELECT doc_id, unnest(a) AS s, generate_subscripts(a, 1) - 1 AS sid FROM (SELECT doc_id, regexp_split_to_array(text, '[.!?\n]+') AS a FROM documents)
    )
  ) WHERE len(u) > 0
)"""
SQL_EVENTS = "seq AS MATERIALIZED (SELECT user_id AS doc_id, list(event_type ORDER BY ts, event_id) AS u FROM events GROUP BY user_id)"


def sql_edges(*gaps: int, seq: str = "seq", name: str = "edges") -> str:
    values = ", ".join(f"({k})" for k in gaps)
    return f"""
{name} AS MATERIALIZED (
  SELECT CAST(gap AS INTEGER) AS gap, u[i] AS src, u[i + gap] AS dst, count(*) AS w
  FROM (SELECT u, gap, unnest(range(1, len(u) - gap + 1)) AS i FROM {seq}, (VALUES {values}) g(gap)) GROUP BY ALL
)"""


def sql_flow(edges: str = "edges", name: str = "flow") -> str:
    return f"""
{name} AS MATERIALIZED (
  SELECT gap, src, dst, w, ow, iw, w / ow AS pf, w / iw AS pb FROM (
    SELECT *, CAST(sum(w) OVER (PARTITION BY gap, src) AS DOUBLE) AS ow, CAST(sum(w) OVER (PARTITION BY gap, dst) AS DOUBLE) AS iw FROM {edges}
  )
)"""


def sql_seeds(n: int, low: int = 50, high: int = 2000, name: str = "seeds") -> str:
    return f"""
{name} AS MATERIALIZED (
  SELECT unit FROM (SELECT unit, count(*) AS n FROM (SELECT unnest(u) AS unit FROM seq) GROUP BY unit)
  WHERE n BETWEEN {low} AND {high} ORDER BY md5(unit), unit LIMIT {n}
)"""


def sql_circle(flow: str = "flow", seeds: str | None = "seeds", name: str = "circle") -> str:
    """gap, i, j, trip, nl, nr at length 1."""
    only = lambda c: f"WHERE {c} IN (SELECT unit FROM {seeds})" if seeds else ""
    return f"""
{name}_right AS (
  SELECT a.gap, a.src AS i, b.src AS j, sum(a.w * b.w / b.iw) AS r, count(*) AS nr, any_value(a.ow) AS oi, any_value(b.ow) AS oj
  FROM {flow} a JOIN {flow} b ON a.gap = b.gap AND a.dst = b.dst {only('a.src')} GROUP BY a.gap, a.src, b.src
), {name}_left AS (
  SELECT a.gap, a.dst AS i, b.dst AS j, sum(a.w * b.w / b.ow) AS l, count(*) AS nl, any_value(a.iw) AS ii, any_value(b.iw) AS ij
  FROM {flow} a JOIN {flow} b ON a.gap = b.gap AND a.src = b.src {only('a.dst')} GROUP BY a.gap, a.dst, b.dst
), {name} AS MATERIALIZED (
  SELECT x.gap, x.i, x.j, pow(r * l, 2) / (oi * oj * ii * ij) AS trip, nl, nr
  FROM {name}_right x JOIN {name}_left y ON x.gap = y.gap AND x.i = y.i AND x.j = y.j
)"""


def sql_weights(mix: dict[int, float], column: str = "gap") -> str:
    return "CASE " + column + " " + " ".join(f"WHEN {k} THEN {v}" for k, v in mix.items()) + " ELSE 0 END"


def sql_swap(beta: dict[int, float], circle: str = "circle", norm: int = 1, name: str = "scored") -> str:
    return f"{name} AS (SELECT i AS target, j AS associate, sum(trip / pow(CAST(nl AS DOUBLE) * nr, {norm}) * {sql_weights(beta)}) AS score FROM {circle} GROUP BY i, j)"


def sql_z(alpha: dict[int, float], direction: str = "forward", flow: str = "flow", seeds: str | None = "seeds", name: str = "z") -> str:
    """gap, seed, node, z for lengths 1 and 2."""
    here, there = ("src", "dst") if direction == "forward" else ("dst", "src")
    only = f"WHERE a.{here} IN (SELECT unit FROM {seeds})" if seeds else ""
    parts = []
    if alpha.get(1):
        parts.append(f"SELECT a.gap, a.{here} AS seed, a.{there} AS node, {alpha[1]} * a.pf * a.pb AS z FROM {flow} a {only}")
    if alpha.get(2):
        parts.append(f"SELECT a.gap, a.{here} AS seed, b.{there} AS node, {alpha[2]} * sum(a.pf * b.pf) * sum(a.pb * b.pb) AS z FROM {flow} a JOIN {flow} b ON a.gap = b.gap AND a.{there} = b.{here} {only} GROUP BY a.gap, a.{here}, b.{there}")
    return f"{name} AS MATERIALIZED (SELECT gap, seed, node, sum(z) AS z FROM ({' UNION ALL '.join(parts)}) GROUP BY gap, seed, node)"


def sql_follow(beta: dict[int, float], normalize: bool = True, z: str = "z", name: str = "scored") -> str:
    value = "z / sum(z) OVER (PARTITION BY gap, seed)" if normalize else "z"
    return f"{name} AS (SELECT seed AS target, node AS associate, sum(v * {sql_weights(beta)}) AS score FROM (SELECT gap, seed, node, {value} AS v FROM {z}) GROUP BY seed, node)"


def sql_cosine(where: str = "", name: str = "scored") -> tuple[str, ...]:
    """Cosine of follower counts: the seeds' rows and all norms are made before they meet."""
    return (
        f"norm AS MATERIALIZED (SELECT src, sqrt(sum(CAST(w AS DOUBLE) * w)) AS n FROM flow {where} GROUP BY src)",
        f"mine AS MATERIALIZED (SELECT src, dst, w FROM flow {where} {'AND' if where else 'WHERE'} src IN (SELECT unit FROM seeds))",
        f"dot AS MATERIALIZED (SELECT a.src AS target, b.src AS associate, sum(CAST(a.w AS DOUBLE) * b.w) AS d FROM mine a JOIN (SELECT * FROM flow {where}) b ON a.dst = b.dst GROUP BY a.src, b.src)",
        f"{name} AS (SELECT target, associate, d / (x.n * y.n) AS score FROM dot JOIN norm x ON target = x.src JOIN norm y ON associate = y.src)",
    )


SQL_SHOWN = "SELECT target, associate, round(ln(score), 6) AS ln_score FROM scored WHERE score > 0"


def sql_top(k: int = 10, include_self: bool = False, scored: str = "scored") -> str:
    own = "" if include_self else "AND target <> associate"
    return f"""
SELECT target, CAST(r AS INTEGER) AS rank, associate, ln_score FROM (
  SELECT target, associate, round(ln(score), 6) AS ln_score, row_number() OVER (PARTITION BY target ORDER BY round(ln(score), 6) DESC, associate) AS r
  FROM {scored} WHERE score > 0 {own}
) WHERE r <= {k}"""


def with_(*parts: str) -> str:
    """WITH all parts but the last, then the last."""
    return "WITH " + ",\n".join(parts[:-1]) + "\n" + parts[-1]


