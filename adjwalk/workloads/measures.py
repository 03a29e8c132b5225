"""Experiments: listings, retrieval and choice accuracy on planted truth, growth, work.

The words of the tables are invented, so truth is planted: chosen words are split into variants
that share all contexts, or followed (preceded) by markers. Corpus 0 is `conversations`, corpus m
the documents of the first m of the twenty sources.
"""

from __future__ import annotations

from pyspark.sql import functions as F

from adjwalk.operators import baselines, experiments, follow, graph, measure, near, nested, ranking, sequences, swap, transition, truth, units
from adjwalk.plans.mix import FOLLOW_ALPHA, FOLLOW_BETA, SWAP_BETA
from adjwalk.registry import query
from adjwalk.sources.io import stored
from adjwalk.workloads.common import SQL_SENTENCES, UNIT, counts, listed, prepared, sentences, sql_circle, sql_cosine, sql_edges, sql_flow, sql_follow, sql_seeds, sql_swap, sql_top, sql_weights, sql_z, table, with_

QUERIES, ITEMS, SIDE = 70, 80, 20
VARIANTS, MARKERS = 8, 10


def corpora(spark, sf_dir):
    """(step, doc_id, sid, units), read into units once: step 0 are the turns, step m the documents that corpus m adds."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("string").alias("doc_id"), "text", experiments.step_of(F.expr("try_cast(substr(source, 4) as int)")).alias("step"))
    turns = table(spark, sf_dir, "conversations").select(F.concat_ws("/", "conv_id", "turn").alias("doc_id"), "text", F.lit(0).alias("step"))
    return stored(sequences.from_text(docs.unionByName(turns), "step", "doc_id"), "sequences")


def documents_counts(seqs):
    """(unit, n_occ) of the documents, those of no subset too."""
    return stored(counts(seqs.where("step is null or step > 0")), "vocab")


def bases(vocab, n):
    return stored(truth.pick(vocab, n), "bases")


DRAWN = ("doc_id", "sid")


def varied(seqs, base, m):
    return truth.variants(seqs.where("step is not null"), base, m, *DRAWN)


def _steps():
    return ", ".join(f"({m})" for m in experiments.STEPS)


SQL_CORPORA = (
    SQL_SENTENCES,
    rf"""turn AS (SELECT doc_id, sid, regexp_extract_all(lower(s), '{UNIT}') AS u FROM (
      SELECT doc_id, unnest(a) AS s, generate_subscripts(a, 1) - 1 AS sid FROM (SELECT concat_ws('/', conv_id, turn) AS doc_id, regexp_split_to_array(text, '[.!?\n]+') AS a FROM conversations)))""",
    f"""corpora AS (
      SELECT m AS corpus, CAST(seq.doc_id AS VARCHAR) AS doc_id, sid, u FROM seq JOIN documents d ON seq.doc_id = d.doc_id, (VALUES {_steps()}) g(m) WHERE TRY_CAST(substr(source, 4) AS INTEGER) < m
      UNION ALL SELECT 0, doc_id, sid, u FROM turn WHERE len(u) > 0
    )""",
    "tok AS (SELECT corpus, doc_id, sid, i - 1 AS pos, u[i] AS unit FROM (SELECT corpus, doc_id, sid, u, unnest(range(1, len(u) + 1)) AS i FROM corpora))",
)
_HASH = "CAST('0x' || substr(md5(concat_ws(':', CAST(doc_id AS VARCHAR), CAST(sid AS VARCHAR), CAST(pos AS VARCHAR))), 1, 6) AS BIGINT)"


def sql_bases(n: int) -> str:
    return f"base AS MATERIALIZED (SELECT unit, n FROM (SELECT unit, count(*) AS n FROM (SELECT unnest(u) AS unit FROM seq) GROUP BY unit) WHERE n BETWEEN 60 AND 3000 ORDER BY md5(unit), unit LIMIT {n})"


def sql_variants(m: int) -> str:
    return f"planted AS MATERIALIZED (SELECT corpus, doc_id, sid, list(CASE WHEN unit IN (SELECT unit FROM base) THEN unit || '~' || ({_HASH} % {m}) ELSE unit END ORDER BY pos) AS u FROM tok GROUP BY corpus, doc_id, sid)"


def sql_successors(m: int, before: bool) -> str:
    mark, shift = ("<", -0.5) if before else (">", 0.5)
    return f"""planted AS MATERIALIZED (SELECT corpus, doc_id, sid, list(unit ORDER BY pos) AS u FROM (
      SELECT corpus, doc_id, sid, CAST(pos AS DOUBLE) AS pos, unit FROM tok UNION ALL
      SELECT corpus, doc_id, sid, pos + {shift}, unit || '{mark}' || (({_HASH} // 2) % {m}) FROM tok WHERE unit IN (SELECT unit FROM base) AND {_HASH} % 2 = 0
    ) GROUP BY corpus, doc_id, sid)"""


def sql_corpus_edges(*gaps: int) -> str:
    values = ", ".join(f"({k})" for k in gaps)
    return f"""edges AS MATERIALIZED (
      SELECT corpus * 100 + gap AS gap, u[i] AS src, u[i + gap] AS dst, count(*) AS w FROM (SELECT corpus, u, gap, unnest(range(1, len(u) - gap + 1)) AS i FROM planted, (VALUES {values}) g(gap)) GROUP BY ALL)"""


def sql_evaluate(n: int) -> str:
    cases = " UNION ALL ".join(f"SELECT corpus, 'Pre@{k}' AS metric, round(sum(CASE WHEN r <= {k} THEN hit ELSE 0 END) / {float(k * n)}, 6) AS value FROM hits GROUP BY corpus" for k in range(1, 11))
    return f"{cases} UNION ALL SELECT corpus, 'MAP', round(sum(CASE WHEN hit = 1 THEN so_far / r ELSE 0.0 END) / {float(10 * n)}, 6) FROM hits GROUP BY corpus"


SQL_HITS = """ranked AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY corpus, target ORDER BY round(ln(score), 6) DESC, associate) AS r FROM scored WHERE score > 0 AND target <> associate) WHERE r <= 10),
hits AS (SELECT corpus, target, r, h AS hit, sum(h) OVER (PARTITION BY corpus, target ORDER BY r) AS so_far FROM (SELECT ranked.*, CASE WHEN truth.target IS NULL THEN 0 ELSE 1 END AS h FROM ranked LEFT JOIN truth USING (target, associate)))"""


def _para_sql(norm: int, select: str) -> str:
    return with_(
        *SQL_CORPORA, sql_bases(QUERIES), sql_variants(VARIANTS), sql_corpus_edges(1, 2), sql_flow(), "seeds AS (SELECT unit || '~0' AS unit FROM base)", sql_circle(),
        f"scored AS (SELECT gap // 100 AS corpus, i AS target, j AS associate, sum(trip / pow(CAST(nl AS DOUBLE) * nr, {norm}) * {sql_weights(SWAP_BETA, 'gap % 100')}) AS score FROM circle GROUP BY 1, 2, 3)",
        f"truth AS (SELECT unit || '~0' AS target, unit || '~' || v AS associate FROM base, range(1, {VARIANTS}) t(v))", SQL_HITS, select,
    )


_CAST = "SELECT CAST(corpus AS INTEGER) AS corpus, metric, value FROM ({})".format


ALL = (0, *experiments.STEPS)


def nested_masses(seqs, wanted_corpora=ALL):
    """Masses of the units of each corpus, n_occ those of the documents."""
    return stored(nested.masses(seqs, (1, 2), wanted_corpora), "masses")


def planting(seqs, vocab, base, m, wanted_corpora=ALL):
    """The corpora with each base split into m variants, and the masses there; only the sequences that hold a base are planted."""
    seqs = seqs.where("step is not null")
    touched = stored(varied(truth.holding(seqs, base), base, m).select("step", "units"), "planted")
    names = stored(base.select(F.explode(F.array(*[F.concat_ws("~", "unit", F.lit(str(v))) for v in range(m)])).alias("unit")), "names")
    changed = stored(nested.masses(touched, (1, 2), wanted_corpora, names), "changed")
    return nested.Planted(seqs.select("step", "units"), touched, base.select("unit"), names), vocab.join(F.broadcast(base), "unit", "left_anti").unionByName(changed)


def _para(spark, sf_dir, norm):
    seqs = corpora(spark, sf_dir)
    vocab = nested_masses(seqs)
    base = bases(vocab, QUERIES)
    wanted = base.select(F.concat(F.col("unit"), F.lit("~0")).alias("unit"))
    found = experiments.ranked(nested.top(*planting(seqs, vocab, base, VARIANTS), wanted, (1, 2), ALL, SWAP_BETA, norm))
    return experiments.evaluate(found, truth.variant_truth(base, VARIANTS), QUERIES)


@query("table2_para", _para_sql(1, _CAST(sql_evaluate(QUERIES))))
def table2_para(spark, sf_dir):
    """Substitutes: MAP and precision of 70 planted words in seven corpora."""
    return _para(spark, sf_dir, 1)


@query("table2_para_raw", _para_sql(0, _CAST(sql_evaluate(QUERIES))))
def table2_para_raw(spark, sf_dir):
    """The same without the division by context pairs."""
    return _para(spark, sf_dir, 0)


@query("growth_para", _para_sql(1, _CAST(sql_evaluate(QUERIES)) + " WHERE metric = 'MAP' AND corpus > 0"))
def growth_para(spark, sf_dir):
    return table2_para(spark, sf_dir).where("metric = 'MAP' and corpus > 0")


_ITEMS = """wanted AS (SELECT unit, greatest(CAST(floor(n / 2) AS BIGINT), 1) AS half FROM base),
other AS (SELECT unit AS other, n FROM (SELECT unit, count(*) AS n FROM (SELECT unnest(u) AS unit FROM seq) GROUP BY unit) WHERE unit NOT IN (SELECT unit FROM base)),
near AS (SELECT unit, other, row_number() OVER (PARTITION BY unit ORDER BY abs(n - half), md5(other), other) AS r FROM wanted JOIN other ON abs(floor(ln(n) * 4) - floor(ln(half) * 4)) <= 1),
choice AS (SELECT unit, unit || '~0' AS target, other AS associate FROM near WHERE r <= 3 UNION ALL SELECT unit, unit || '~0', unit || '~1' FROM wanted)"""


def _choice_sql(select: str) -> str:
    return with_(
        *SQL_CORPORA, sql_bases(ITEMS), sql_variants(2), sql_corpus_edges(1, 2), sql_flow(), "seeds AS (SELECT unit || '~0' AS unit FROM base)", sql_circle(),
        f"scored AS (SELECT gap // 100 AS corpus, i AS target, j AS associate, sum(trip / (CAST(nl AS DOUBLE) * nr) * {sql_weights(SWAP_BETA, 'gap % 100')}) AS score FROM circle GROUP BY 1, 2, 3)",
        _ITEMS,
        """best AS (SELECT * FROM (SELECT c.corpus, unit, choice.associate, score, row_number() OVER (PARTITION BY c.corpus, unit ORDER BY round(ln(score), 6) DESC NULLS LAST, choice.associate) AS r
           FROM choice CROSS JOIN (SELECT DISTINCT corpus FROM (SELECT gap // 100 AS corpus FROM edges)) c LEFT JOIN scored s ON s.corpus = c.corpus AND s.target = choice.target AND s.associate = choice.associate) WHERE r = 1)""",
        select,
    )


_ACCURACY = "SELECT CAST(corpus AS INTEGER) AS corpus, count(*) AS n_items, round(avg(CASE WHEN associate = unit || '~1' THEN 1.0 ELSE 0.0 END), 6) AS accuracy, round(avg(CASE WHEN score IS NULL THEN 0.0 ELSE 1.0 END), 6) AS answered FROM best"


def _items(vocab):
    base = bases(vocab, ITEMS)
    return base, stored(truth.choice_items(base, vocab), "items")


def _choices(spark, sf_dir, wanted_corpora=(0, *experiments.STEPS)):
    """(corpus, target, associate, score) of the items' choices alone, the corpora and the items."""
    seqs = corpora(spark, sf_dir)
    vocab = nested_masses(seqs, wanted_corpora)
    base, items = _items(vocab.where("n_occ > 0"))
    wanted = stored(items.select(F.col("target").alias("i"), F.explode("choices").alias("j")), "wanted")
    scores = nested.of_pairs(*planting(seqs, vocab, base, 2, wanted_corpora), wanted, (1, 2), wanted_corpora, SWAP_BETA)
    return scores, nested.paired(vocab, wanted_corpora), items


@query("table3_choice", _choice_sql(_ACCURACY + " GROUP BY corpus"))
def table3_choice(spark, sf_dir):
    """80 four-choice items in seven corpora: the twin against three words of like frequency."""
    return experiments.choices(*_choices(spark, sf_dir))


@query("growth_toefl", _choice_sql(_ACCURACY + " WHERE corpus > 0 GROUP BY corpus"))
def growth_toefl(spark, sf_dir):
    return table3_choice(spark, sf_dir).where("corpus > 0")


@query("toefl_accuracy", _choice_sql(_ACCURACY.replace("CAST(corpus AS INTEGER) AS corpus, ", "") + " WHERE corpus = 20"))
def toefl_accuracy(spark, sf_dir):
    """The whole corpus through the plain measure."""
    scores, _, items = _choices(spark, sf_dir, (20,))
    found = measure.choice_accuracy(items, scores.drop("corpus"))
    return found.select("n_items", F.round("accuracy", 6).alias("accuracy"), F.round("answered", 6).alias("answered"))


_RANDOM = "chance AS (SELECT unit AS item_id, list(associate ORDER BY md5(unit || ':' || associate), associate)[1] AS choice FROM choice GROUP BY unit)"
_SQL_ITEMS = (SQL_SENTENCES, sql_bases(ITEMS), _ITEMS, _RANDOM)


@query("base_random", with_(*_SQL_ITEMS, "SELECT item_id, choice FROM chance"))
def base_random(spark, sf_dir):
    """A choice by hash for each item."""
    return baselines.random_choice(_items(stored(counts(sentences(spark, sf_dir)), "vocab"))[1])


@query(
    "toefl_report",
    _choice_sql(
        f"SELECT 'corpus ' || corpus AS who, accuracy FROM ({_ACCURACY} GROUP BY corpus) UNION ALL SELECT 'human', 0.516 UNION ALL "
        f"SELECT 'random choice', round(avg(CASE WHEN choice = item_id || '~1' THEN 1.0 ELSE 0.0 END), 6) FROM ({_RANDOM.removeprefix('chance AS (')}"
    ),
)
def toefl_report(spark, sf_dir):
    """(who, accuracy): each corpus, chance by hash, and the published human score of 51.6 %."""
    scores, found, items = _choices(spark, sf_dir)
    random = baselines.random_choice(items).join(items, "item_id").agg(F.round(F.avg((F.col("choice") == F.col("answer")).cast("double")), 6).alias("accuracy"))
    mine = experiments.choices(scores, found, items).select(F.concat(F.lit("corpus "), F.col("corpus").cast("string")).alias("who"), "accuracy")
    return mine.unionByName(random.select(F.lit("random choice").alias("who"), "accuracy")).unionByName(spark.createDataFrame([("human", 0.516)], "who string, accuracy double"))


def _syn_sql(select: str, where: str = "") -> str:
    parts = []
    for direction, before in (("forward", False), ("backward", True)):
        mark = "<" if before else ">"
        inner = with_(
            *SQL_CORPORA, sql_bases(SIDE), sql_successors(MARKERS, before), sql_corpus_edges(1, 2, 3), sql_flow(), "seeds AS (SELECT unit FROM base)", sql_z(FOLLOW_ALPHA, direction),
            f"scored AS (SELECT gap // 100 AS corpus, seed AS target, node AS associate, sum(v * {sql_weights(FOLLOW_BETA, 'gap % 100')}) AS score FROM (SELECT gap, seed, node, z / sum(z) OVER (PARTITION BY gap, seed) AS v FROM z) GROUP BY 1, 2, 3)",
            f"truth AS (SELECT unit AS target, unit || '{mark}' || v AS associate FROM base, range(0, {MARKERS}) t(v))", SQL_HITS, select,
        )
        parts.append(f"SELECT '{direction}' AS direction, * FROM ({inner}){where}")
    return " UNION ALL ".join(parts)


@query("table5_syn", _syn_sql(_CAST(sql_evaluate(SIDE))))
def table5_syn(spark, sf_dir):
    """Followers and predecessors: MAP and precision of 20 planted words a direction in seven corpora."""
    seqs = corpora(spark, sf_dir)
    base = bases(documents_counts(seqs), SIDE)
    out = None
    for direction, before in (("forward", False), ("backward", True)):
        marked = truth.successors(seqs.where("step is not null"), base, MARKERS, *DRAWN, before=before)
        f = stored(experiments.grown(marked, (1, 2, 3)), "flows")
        found = experiments.ranked(experiments.follow_scores(f, base.select("unit"), FOLLOW_ALPHA, FOLLOW_BETA, direction))
        part = experiments.evaluate(found, truth.successor_truth(base, MARKERS, before), SIDE).select(F.lit(direction).alias("direction"), "*")
        out = part if out is None else out.unionByName(part)
    return out


@query("growth_syn", _syn_sql(_CAST(sql_evaluate(SIDE)), " WHERE metric = 'MAP' AND corpus > 0"))
def growth_syn(spark, sf_dir):
    return table5_syn(spark, sf_dir).where("metric = 'MAP' and corpus > 0")


@query("table1_listing", with_(SQL_SENTENCES, sql_edges(1, 2), sql_flow(), sql_seeds(9, 60, 3000), sql_circle(), sql_swap(SWAP_BETA), sql_top(10, True)))
def table1_listing(spark, sf_dir):
    """Ten best substitutes of nine words, themselves included."""
    return listed(swap.top(*prepared(spark, sf_dir, (1, 2), 9, 60, 3000), include_self=True))


@query(
    "table4_listing",
    " UNION ALL ".join(
        f"SELECT '{d}' AS direction, * FROM ({with_(SQL_SENTENCES, sql_edges(1, 2, 3), sql_flow(), sql_seeds(5, 60, 3000), sql_z(FOLLOW_ALPHA, d), sql_follow(FOLLOW_BETA), sql_top())})" for d in ("forward", "backward")
    ),
)
def table4_listing(spark, sf_dir):
    """Ten best followers and predecessors of five words."""
    f, s = prepared(spark, sf_dir, (1, 2, 3), 5, 60, 3000)
    part = lambda d: listed(follow.top(f, s, direction=d)).select(F.lit(d).alias("direction"), "*")
    return part("forward").unionByName(part("backward"))


SQL_RANKED = (SQL_SENTENCES, sql_bases(QUERIES), "tok AS (SELECT doc_id, sid, i - 1 AS pos, u[i] AS unit FROM (SELECT doc_id, sid, u, unnest(range(1, len(u) + 1)) AS i FROM seq))",
    f"planted AS MATERIALIZED (SELECT 0 AS corpus, doc_id, sid, list(CASE WHEN unit IN (SELECT unit FROM base) THEN unit || '~' || ({_HASH} % {VARIANTS}) ELSE unit END ORDER BY pos) AS u FROM tok GROUP BY doc_id, sid)",
    sql_corpus_edges(1, 2), sql_flow(), "seeds AS (SELECT unit || '~0' AS unit FROM base)", sql_circle(), sql_swap(SWAP_BETA),
    f"truth AS (SELECT unit || '~0' AS target, unit || '~' || v AS associate FROM base, range(1, {VARIANTS}) t(v))",
    "ranked AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY target ORDER BY round(ln(score), 6) DESC, associate) AS r FROM scored WHERE score > 0 AND target <> associate) WHERE r <= 10)",
    "hits AS (SELECT target, r, h, sum(h) OVER (PARTITION BY target ORDER BY r) AS so_far FROM (SELECT ranked.*, CASE WHEN truth.target IS NULL THEN 0 ELSE 1 END AS h FROM ranked LEFT JOIN truth USING (target, associate)))")


def planted_ranking(spark, sf_dir):
    """Ranked substitutes of the planted words in all documents, the truth and the queries."""
    seqs = stored(sentences(spark, sf_dir), "sequences")
    base = bases(counts(seqs), QUERIES)
    wanted = base.select(F.concat(F.col("unit"), F.lit("~0")).alias("unit"))
    planted = stored(truth.variants(seqs, base, VARIANTS, *DRAWN).select("units"), "planted")
    vocab = stored(near.masses(planted, (1, 2)), "masses")
    found = stored(ranking.top(near.swap(planted, vocab, stored(wanted, "seeds"), (1, 2))), "ranked")
    return found, truth.variant_truth(base, VARIANTS), wanted.withColumnRenamed("unit", "target")


@query("eval_precision", with_(*SQL_RANKED, f"SELECT CAST(k AS INTEGER) AS k, round(sum(CASE WHEN r <= k THEN h ELSE 0 END) / (k * {float(QUERIES)}), 6) AS precision FROM hits, range(1, 11) t(k) GROUP BY k"))
def eval_precision(spark, sf_dir):
    return measure.precision_at(*planted_ranking(spark, sf_dir)).select("k", F.round("precision", 6).alias("precision"))


_AP = {"cutoff": "10.0", "hits": "sum(h)", "known": f"{VARIANTS - 1}.0"}


@query(
    "eval_map",
    with_(
        *SQL_RANKED,
        " UNION ALL ".join(
            f"SELECT '{n}' AS denominator, round(sum(a) / {float(QUERIES)}, 6) AS map FROM (SELECT target, CASE WHEN sum(h) = 0 THEN 0.0 ELSE sum(CASE WHEN h = 1 THEN so_far / r ELSE 0.0 END) / {d} END AS a FROM hits GROUP BY target)"
            for n, d in _AP.items()
        ),
    ),
)
def eval_map(spark, sf_dir):
    """Mean average precision under the three denominators."""
    ranked, known, wanted = planted_ranking(spark, sf_dir)
    parts = [measure.mean_average_precision(ranked, known, wanted, denominator=n).select(F.lit(n).alias("denominator"), F.round("map", 6).alias("map")) for n in _AP]
    return parts[0].unionByName(parts[1]).unionByName(parts[2])


@query(
    "corpus_profile",
    rf"""SELECT 'documents' AS corpus, count(DISTINCT doc_id) AS n_docs, count(DISTINCT unit) AS n_units, count(*) AS n_tokens FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '{UNIT}')) AS unit FROM documents)
    UNION ALL SELECT 'conversations', count(DISTINCT doc_id), count(DISTINCT unit), count(*) FROM (SELECT concat_ws('/', conv_id, turn) AS doc_id, unnest(regexp_extract_all(lower(text), '{UNIT}')) AS unit FROM conversations)""",
)
def corpus_profile(spark, sf_dir):
    docs = table(spark, sf_dir, "documents").select(F.lit("documents").alias("corpus"), "doc_id", "text")
    turns = table(spark, sf_dir, "conversations").select(F.lit("conversations").alias("corpus"), F.concat_ws("/", "conv_id", "turn").alias("doc_id"), "text")
    part = lambda df, n: measure.corpus_profile(units.explode(units.tokenize(df, "text"), "doc_id"), "doc_id").select(F.lit(n).alias("corpus"), "n_docs", "n_units", "n_tokens")
    return part(docs, "documents").unionByName(part(turns, "conversations"))


@query("growth_curve", with_(*SQL_CORPORA, "SELECT CAST(corpus AS INTEGER) AS corpus, count(DISTINCT doc_id) AS n_docs, count(DISTINCT unit) AS n_units, count(*) AS n_tokens FROM tok GROUP BY corpus"))
def growth_curve(spark, sf_dir):
    """Size of each corpus of the growth experiments."""
    seqs = corpora(spark, sf_dir).where("step is not null")
    inside = F.filter(F.array(*[F.lit(m) for m in (0, *experiments.STEPS)]), lambda m: F.when(F.col("step") == 0, m == 0).otherwise(m >= F.col("step")))
    docs = seqs.groupBy("step", "doc_id").agg(F.sum(F.size("units")).alias("n")).select(F.explode(inside).alias("corpus"), "n")
    words = seqs.select("step", F.explode("units").alias("unit")).distinct().select(F.explode(inside).alias("corpus"), "unit").distinct()
    sizes = docs.groupBy("corpus").agg(F.count(F.lit(1)).alias("n_docs"), F.sum("n").alias("n_tokens"))
    return sizes.join(words.groupBy("corpus").agg(F.count(F.lit(1)).alias("n_units")), "corpus").select("corpus", "n_docs", "n_units", "n_tokens")


@query(
    "work_predicted",
    with_(
        SQL_SENTENCES, sql_edges(1, 2), sql_seeds(QUERIES),
        "r AS (SELECT gap, sum(n) AS right_rows FROM edges JOIN (SELECT gap, dst, count(*) AS n FROM edges GROUP BY gap, dst) USING (gap, dst) WHERE src IN (SELECT unit FROM seeds) GROUP BY gap)",
        "l AS (SELECT gap, sum(n) AS left_rows FROM edges JOIN (SELECT gap, src, count(*) AS n FROM edges GROUP BY gap, src) USING (gap, src) WHERE dst IN (SELECT unit FROM seeds) GROUP BY gap)",
        "SELECT gap, CAST(right_rows AS BIGINT) AS right_rows, CAST(left_rows AS BIGINT) AS left_rows FROM r JOIN l USING (gap)",
    ),
)
def work_predicted(spark, sf_dir):
    """Rows that the two joins of the seeded swap score will make."""
    return swap.work(*prepared(spark, sf_dir, (1, 2), QUERIES))


# The rivals under the same measures, on all documents. A method stands where a corpus does in the experiments.
_SQL_STOP = (
    "stop AS MATERIALIZED (SELECT unit FROM (SELECT unnest(u) AS unit FROM seq) GROUP BY unit ORDER BY count(*) DESC, unit LIMIT 100)",
    "without AS MATERIALIZED (SELECT corpus, doc_id, sid, list(u[i] ORDER BY i) AS u FROM (SELECT corpus, doc_id, sid, u, unnest(range(1, len(u) + 1)) AS i FROM planted) WHERE u[i] NOT IN (SELECT unit FROM stop) GROUP BY corpus, doc_id, sid)",
)


def _sql_edges_of(source: str, name: str) -> str:
    return f"""{name} AS MATERIALIZED (
      SELECT gap, u[i] AS src, u[i + gap] AS dst, count(*) AS w FROM (SELECT u, gap, unnest(range(1, len(u) - gap + 1)) AS i FROM {source}, (VALUES (1), (2), (3)) g(gap)) GROUP BY ALL)"""


_SQL_TOKENS = "tok AS (SELECT 0 AS corpus, doc_id, sid, i - 1 AS pos, u[i] AS unit FROM (SELECT doc_id, sid, u, unnest(range(1, len(u) + 1)) AS i FROM seq))"
_SQL_LIFT = "SELECT src AS target, dst AS associate, exp(ln(w * (SELECT sum(w) FROM flow WHERE gap = 1) / (ow * iw))) AS score FROM flow WHERE gap = 1 AND src IN (SELECT unit FROM seeds)"
_SQL_COUNT = "SELECT src AS target, dst AS associate, CAST(w AS DOUBLE) AS score FROM flow WHERE gap = 1 AND src IN (SELECT unit FROM seeds)"
_SQL_ONE_WAY = f"SELECT src AS target, dst AS associate, sum(pf * {sql_weights(FOLLOW_BETA)}) AS score FROM flow WHERE src IN (SELECT unit FROM seeds) GROUP BY src, dst"


def _sql_swap_of(circle: str, norm: int = 1, beta=SWAP_BETA) -> str:
    return f"SELECT i AS target, j AS associate, sum(trip / pow(CAST(nl AS DOUBLE) * nr, {norm}) * {sql_weights(beta)}) AS score FROM {circle} WHERE gap IN ({', '.join(map(str, beta))}) GROUP BY i, j"


def _sql_follow_of(z: str, beta) -> str:
    return f"SELECT seed AS target, node AS associate, sum(v * {sql_weights(beta)}) AS score FROM (SELECT gap, seed, node, z / sum(z) OVER (PARTITION BY gap, seed) AS v FROM {z} WHERE gap IN ({', '.join(map(str, beta))})) GROUP BY seed, node"


def _sql_methods(parts: dict[str, str]) -> str:
    return "scored AS (" + " UNION ALL ".join(f"SELECT {k} AS corpus, target, associate, score FROM ({sql})" for k, sql in enumerate(parts.values())) + ")"


def _sql_named(methods, select: str) -> str:
    return f"SELECT CASE corpus {' '.join(f"WHEN {k} THEN '{n}'" for k, n in enumerate(methods))} END AS method, * EXCLUDE (corpus) FROM ({select})"


_SUBSTITUTES = {
    "swap": _sql_swap_of("circle"), "swap, not normalised": _sql_swap_of("circle", 0), "swap without stop units": _sql_swap_of("bare_circle"),
    "cosine": "SELECT * FROM cosine", "count": _SQL_COUNT, "lift": _SQL_LIFT, "one way": _SQL_ONE_WAY,
}
_FOLLOWERS = {"follow": _sql_follow_of("z", FOLLOW_BETA), "one way": _SQL_ONE_WAY, "count": _SQL_COUNT, "lift": _SQL_LIFT}
_MIXES = {"K=1": {1: 1.0}, "K=2, .8 .2": SWAP_BETA, "K=2, .5 .5": {1: 0.5, 2: 0.5}, "K=3, .7 .2 .1": FOLLOW_BETA}
_WALKS = {
    "s=1, K=1": ({1: 1.0}, {1: 1.0}), "s=1, K=3": ({1: 1.0}, FOLLOW_BETA), "s=2, K=1": (FOLLOW_ALPHA, {1: 1.0}), "s=2, K=3": (FOLLOW_ALPHA, FOLLOW_BETA), "s=2 only, K=3": ({2: 1.0}, FOLLOW_BETA),
}
_LENGTHS = {"short_z": {1: 1.0}, "z": FOLLOW_ALPHA, "long_z": {2: 1.0}}


def _sql_substitutes(n: int, variants: int) -> tuple[str, ...]:
    return (
        SQL_SENTENCES, sql_bases(n), _SQL_TOKENS, sql_variants(variants), _sql_edges_of("planted", "edges"), sql_flow(), "seeds AS MATERIALIZED (SELECT unit || '~0' AS unit FROM base)", sql_circle(),
        *_SQL_STOP, _sql_edges_of("without", "bare_edges"), sql_flow("bare_edges", "bare_flow"), sql_circle("bare_flow", name="bare_circle"), *sql_cosine("WHERE gap = 1", "cosine"), _sql_methods(_SUBSTITUTES),
    )


def _as_methods(parts: list):
    out = None
    for k, part in enumerate(parts):
        part = part.select(F.lit(k).alias("corpus"), "target", "associate", "score")
        out = part if out is None else out.unionByName(part)
    return out


def _name(df, methods):
    return df.withColumn("method", F.element_at(F.array(*[F.lit(n) for n in methods]), F.col("corpus") + 1)).drop("corpus")


def _substitutes(spark, sf_dir, n, m):
    """Scores of every method on all documents with planted variants, the bases and the vocabulary."""
    seqs = stored(sentences(spark, sf_dir), "sequences")
    vocab = stored(counts(seqs), "vocab")
    base = bases(vocab, n)
    planted = stored(truth.variants(seqs, base, m, *DRAWN), "planted")
    wanted = base.select(F.concat(F.col("unit"), F.lit("~0")).alias("unit"))
    f = stored(transition.flow(graph.build(planted, (1, 2, 3))), "flows")
    stop = baselines.stop_units(vocab, 100).agg(F.collect_list("unit")).scalar()
    bare = planted.withColumn("__stop", stop).withColumn("units", F.filter("units", lambda u: ~F.array_contains("__stop", u)))
    g = stored(transition.flow(graph.build(bare, (1, 2))), "flows")
    one = [
        swap.score(f, wanted), swap.score(f, wanted, context_norm=0), swap.score(g, wanted), baselines.context_cosine(f, wanted),
        baselines.count(f, wanted), baselines.lift(f, wanted), follow.one_way(f, wanted),
    ]
    return _as_methods(one), base, vocab


@query("table2_baselines", with_(*_sql_substitutes(QUERIES, VARIANTS), f"truth AS (SELECT unit || '~0' AS target, unit || '~' || v AS associate FROM base, range(1, {VARIANTS}) t(v))", SQL_HITS, _sql_named(_SUBSTITUTES, sql_evaluate(QUERIES))))
def table2_baselines(spark, sf_dir):
    """MAP and precision of 70 planted words by the swap score and by what it is compared with."""
    scores, base, _ = _substitutes(spark, sf_dir, QUERIES, VARIANTS)
    return _name(experiments.evaluate(experiments.ranked(scores), truth.variant_truth(base, VARIANTS), QUERIES), _SUBSTITUTES)


@query(
    "table3_baselines",
    with_(
        *_sql_substitutes(ITEMS, 2), _ITEMS,
        f"""best AS (SELECT * FROM (SELECT c.corpus, unit, choice.associate, score, row_number() OVER (PARTITION BY c.corpus, unit ORDER BY round(ln(score), 6) DESC NULLS LAST, choice.associate) AS r
           FROM choice CROSS JOIN (SELECT unnest(range({len(_SUBSTITUTES)})) AS corpus) c LEFT JOIN scored s ON s.corpus = c.corpus AND s.target = choice.target AND s.associate = choice.associate) WHERE r = 1)""",
        _sql_named(_SUBSTITUTES, _ACCURACY + " GROUP BY corpus"),
    ),
)
def table3_baselines(spark, sf_dir):
    """The choice test by the swap score and by what it is compared with."""
    scores, base, vocab = _substitutes(spark, sf_dir, ITEMS, 2)
    items = stored(truth.choice_items(base, vocab), "items")
    methods = spark.range(len(_SUBSTITUTES)).select(F.col("id").cast("int").alias("corpus"))
    return _name(experiments.choices(scores, methods, items), _SUBSTITUTES)


@query("table3_factorized")
def table3_factorized(spark, sf_dir):
    """(method, n_items, accuracy, answered) of the choice test by cosines in latent spaces of the 3,000 most frequent units and those of the items."""
    seqs = stored(sentences(spark, sf_dir), "sequences")
    vocab = stored(counts(seqs), "vocab")
    base, items = _items(vocab)
    f = stored(transition.flow(graph.build(truth.variants(seqs, base, 2, *DRAWN), (1,))), "flows")
    wanted = items.select("target", F.explode("choices").alias("associate"))
    listed_units = baselines.stop_units(vocab, 3000).union(wanted.select("target")).union(wanted.select("associate")).distinct()
    out = None
    for rank in (4, 16):
        found = measure.choice_accuracy(items, baselines.factorized(f, listed_units, rank, rounds=3, pairs=wanted))
        part = found.select(F.lit(f"factorised, rank {rank}").alias("method"), "n_items", F.round("accuracy", 6).alias("accuracy"), F.round("answered", 6).alias("answered"))
        out = part if out is None else out.unionByName(part)
    return out


@query(
    "table5_baselines",
    with_(
        SQL_SENTENCES, sql_bases(SIDE), _SQL_TOKENS, sql_successors(MARKERS, False), _sql_edges_of("planted", "edges"), sql_flow(), "seeds AS MATERIALIZED (SELECT unit FROM base)", sql_z(FOLLOW_ALPHA), _sql_methods(_FOLLOWERS),
        f"truth AS (SELECT unit AS target, unit || '>' || v AS associate FROM base, range(0, {MARKERS}) t(v))", SQL_HITS, _sql_named(_FOLLOWERS, sql_evaluate(SIDE)),
    ),
)
def table5_baselines(spark, sf_dir):
    """MAP and precision of planted followers by round trips, one-way trips, counts and lift."""
    seqs = stored(sentences(spark, sf_dir), "sequences")
    base = bases(counts(seqs), SIDE)
    f = stored(transition.flow(graph.build(truth.successors(seqs, base, MARKERS, *DRAWN), (1, 2, 3))), "flows")
    s = base.select("unit")
    scores = _as_methods([follow.score(f, s), follow.one_way(f, s), baselines.count(f, s), baselines.lift(f, s)])
    return _name(experiments.evaluate(experiments.ranked(scores), truth.successor_truth(base, MARKERS), SIDE), _FOLLOWERS)


@query(
    "table2_mixes",
    with_(
        SQL_SENTENCES, sql_bases(QUERIES), _SQL_TOKENS, sql_variants(VARIANTS), _sql_edges_of("planted", "edges"), sql_flow(), "seeds AS MATERIALIZED (SELECT unit || '~0' AS unit FROM base)", sql_circle(),
        _sql_methods({n: _sql_swap_of("circle", beta=b) for n, b in _MIXES.items()}),
        f"truth AS (SELECT unit || '~0' AS target, unit || '~' || v AS associate FROM base, range(1, {VARIANTS}) t(v))", SQL_HITS, _sql_named(_MIXES, sql_evaluate(QUERIES)),
    ),
)
def table2_mixes(spark, sf_dir):
    """How the gap weights move MAP and precision of substitutes."""
    seqs = stored(sentences(spark, sf_dir), "sequences")
    base = bases(counts(seqs), QUERIES)
    f = stored(transition.flow(graph.build(truth.variants(seqs, base, VARIANTS, *DRAWN), (1, 2, 3))), "flows")
    circles = stored(swap.circle_1(f, base.select(F.concat(F.col("unit"), F.lit("~0")).alias("unit"))), "circles")
    scores = _as_methods([swap.mixed(circles, beta) for beta in _MIXES.values()])
    return _name(experiments.evaluate(experiments.ranked(scores), truth.variant_truth(base, VARIANTS), QUERIES), _MIXES)


@query(
    "table5_mixes",
    with_(
        SQL_SENTENCES, sql_bases(SIDE), _SQL_TOKENS, sql_successors(MARKERS, False), _sql_edges_of("planted", "edges"), sql_flow(), "seeds AS MATERIALIZED (SELECT unit FROM base)",
        *[sql_z(alpha, name=z) for z, alpha in _LENGTHS.items()],
        _sql_methods({n: _sql_follow_of(next(z for z, x in _LENGTHS.items() if x == a), b) for n, (a, b) in _WALKS.items()}),
        f"truth AS (SELECT unit AS target, unit || '>' || v AS associate FROM base, range(0, {MARKERS}) t(v))", SQL_HITS, _sql_named(_WALKS, sql_evaluate(SIDE)),
    ),
)
def table5_mixes(spark, sf_dir):
    """How walk lengths and gap weights move MAP and precision of followers."""
    seqs = stored(sentences(spark, sf_dir), "sequences")
    base = bases(counts(seqs), SIDE)
    f = stored(transition.flow(graph.build(truth.successors(seqs, base, MARKERS, *DRAWN), (1, 2, 3))), "flows")
    scores = _as_methods([follow.score(f, base.select("unit"), alpha, beta) for alpha, beta in _WALKS.values()])
    return _name(experiments.evaluate(experiments.ranked(scores), truth.successor_truth(base, MARKERS), SIDE), _WALKS)


_BIAS = {"swap": _sql_swap_of("circle"), "swap, not normalised": _sql_swap_of("circle", 0), "count": _SQL_COUNT, "one way": _SQL_ONE_WAY}
FREQUENT = 100


@query(
    "table3_frequency",
    with_(
        SQL_SENTENCES, sql_bases(ITEMS), _SQL_TOKENS, sql_variants(2), _sql_edges_of("planted", "edges"), sql_flow(), "seeds AS MATERIALIZED (SELECT unit || '~0' AS unit FROM base)", sql_circle(), _sql_methods(_BIAS),
        f"pool AS MATERIALIZED (SELECT unit AS other FROM (SELECT unit, count(*) AS n FROM (SELECT unnest(u) AS unit FROM seq) GROUP BY unit) WHERE unit NOT IN (SELECT unit FROM base) ORDER BY n DESC, unit LIMIT {FREQUENT})",
        """choice AS (SELECT unit, unit || '~0' AS target, other AS associate FROM (SELECT unit, other, row_number() OVER (PARTITION BY unit ORDER BY md5(unit || ':' || other), other) AS r FROM base, pool) WHERE r <= 3
           UNION ALL SELECT unit, unit || '~0', unit || '~1' FROM base)""",
        f"""best AS (SELECT * FROM (SELECT c.corpus, unit, choice.associate, score, row_number() OVER (PARTITION BY c.corpus, unit ORDER BY round(ln(score), 6) DESC NULLS LAST, choice.associate) AS r
           FROM choice CROSS JOIN (SELECT unnest(range({len(_BIAS)})) AS corpus) c LEFT JOIN scored s ON s.corpus = c.corpus AND s.target = choice.target AND s.associate = choice.associate) WHERE r = 1)""",
        _sql_named(_BIAS, _ACCURACY + " GROUP BY corpus"),
    ),
)
def table3_frequency(spark, sf_dir):
    """The choice test against very frequent words: what the division by context pairs is meant for."""
    seqs = stored(sentences(spark, sf_dir), "sequences")
    vocab = stored(counts(seqs), "vocab")
    base = bases(vocab, ITEMS)
    items = stored(truth.frequent_items(base, baselines.stop_units(vocab.join(base.select("unit"), "unit", "left_anti"), FREQUENT)), "items")
    f = stored(transition.flow(graph.build(truth.variants(seqs, base, 2, *DRAWN), (1, 2, 3))), "flows")
    wanted = items.select(F.col("target").alias("i"), F.explode("choices").alias("j"))
    s = items.select(F.col("target").alias("unit"))
    scores = _as_methods([swap.score(f, s, pairs=wanted), swap.score(f, s, context_norm=0, pairs=wanted), baselines.count(f, s), follow.one_way(f, s)])
    methods = spark.range(len(_BIAS)).select(F.col("id").cast("int").alias("corpus"))
    return _name(experiments.choices(scores, methods, items), _BIAS)
