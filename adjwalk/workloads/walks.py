"""Walks on the sentence graph of documents and on the five event types."""

from __future__ import annotations

from pyspark.sql import functions as F

from adjwalk.operators import walk
from adjwalk.registry import query
from adjwalk.workloads.common import SQL_EVENTS, SQL_SENTENCES, event_flows, flows, seeds, sql_edges, sql_flow, sql_seeds, with_

_BASE = (SQL_SENTENCES, sql_edges(1), sql_flow(), sql_seeds(5), "d0 AS (SELECT 1 AS gap, unit AS seed, unit AS node, 1.0::DOUBLE AS p FROM seeds)")
_END = {("fwd", "row"): ("src", "dst", "pf"), ("bwd", "row"): ("dst", "src", "pb"), ("fwd", "col"): ("dst", "src", "pf"), ("bwd", "col"): ("src", "dst", "pb")}


def _hops(length: int, way: str, side: str = "row") -> list[str]:
    here, there, p = _END[way, side]
    return [f"d{k} AS (SELECT d.gap, seed, {there} AS node, sum(p * {p}) AS p FROM d{k - 1} d JOIN flow f ON f.gap = d.gap AND f.{here} = d.node GROUP BY d.gap, seed, {there})" for k in range(1, length + 1)]


def _sql(length: int, way: str, side: str = "row") -> str:
    return with_(*_BASE, *_hops(length, way, side), f"SELECT CAST(gap AS INTEGER) AS gap, seed, node, round(ln(p), 6) AS ln_p FROM d{length}")


def _shown(dist):
    return dist.select("gap", "seed", "node", F.round(F.ln("p"), 6).alias("ln_p"))


@query("walk_zero", _sql(0, "fwd"))
def walk_zero(spark, sf_dir):
    return _shown(walk.start(flows(spark, sf_dir), seeds(spark, sf_dir, 5)))


@query("walk_step", _sql(1, "fwd"))
def walk_step(spark, sf_dir):
    f = flows(spark, sf_dir)
    return _shown(walk.step(walk.start(f, seeds(spark, sf_dir, 5)), f, "fwd"))


@query("walk_forward_2", _sql(2, "fwd"))
def walk_forward_2(spark, sf_dir):
    return _shown(walk.reach(flows(spark, sf_dir), seeds(spark, sf_dir, 5), 2, "fwd"))


@query("walk_forward_3", _sql(3, "fwd"))
def walk_forward_3(spark, sf_dir):
    return _shown(walk.reach(flows(spark, sf_dir), seeds(spark, sf_dir, 5), 3, "fwd"))


@query("walk_backward_2", _sql(2, "bwd"))
def walk_backward_2(spark, sf_dir):
    return _shown(walk.reach(flows(spark, sf_dir), seeds(spark, sf_dir, 5), 2, "bwd"))


@query("walk_arrive_2", _sql(2, "bwd", "col"))
def walk_arrive_2(spark, sf_dir):
    return _shown(walk.arrive(flows(spark, sf_dir), seeds(spark, sf_dir, 5), 2, "bwd"))


_POWER = [f"m{k} AS (SELECT m.gap, m.src, f.dst, sum(m.pf * f.pf) AS pf FROM {'flow' if k == 2 else f'm{k - 1}'} m JOIN flow f ON f.gap = m.gap AND f.src = m.dst GROUP BY m.gap, m.src, f.dst)" for k in (2, 3, 4, 5)]


@query("walk_power_events", with_(SQL_EVENTS, sql_edges(1, 2), sql_flow(), *_POWER, "SELECT gap, src AS seed, dst AS node, round(ln(pf), 6) AS ln_p FROM m5"))
def walk_power_events(spark, sf_dir):
    return _shown(walk.power(event_flows(spark, sf_dir, (1, 2)), 5))


_CUT = [h.replace(f"GROUP BY d.gap, seed, {_END['fwd', 'row'][1]}", f"GROUP BY d.gap, seed, {_END['fwd', 'row'][1]} HAVING sum(p * pf) >= 0.001") for h in _hops(2, "fwd")]


@query("walk_cut", with_(*_BASE, *_CUT, "SELECT CAST(gap AS INTEGER) AS gap, seed, round(1 - sum(p), 9) AS dropped_mass FROM d2 GROUP BY gap, seed"))
def walk_cut(spark, sf_dir):
    """The flagged approximation: steps below 0.001 are dropped, and what that loses is told."""
    dist = walk.reach(flows(spark, sf_dir), seeds(spark, sf_dir, 5), 2, "fwd", min_p=0.001)
    return walk.lost_mass(dist).select("gap", "seed", F.round("dropped_mass", 9).alias("dropped_mass"))


def _types(spark):
    return spark.createDataFrame([("purchase",), ("click",)], "unit string")


_TYPES = "seeds(unit) AS (VALUES ('purchase'), ('click'))"
_PATHS = """paths AS (
  SELECT a.gap, a.src AS seed, a.src || ' ' || b.src || ' ' || c.src || ' ' || c.dst AS path, a.pf * b.pf * c.pf AS p
  FROM flow a JOIN flow b ON a.gap = b.gap AND a.dst = b.src JOIN flow c ON b.gap = c.gap AND b.dst = c.src WHERE a.src IN (SELECT unit FROM seeds)
)"""


@query("walk_paths", with_(SQL_EVENTS, sql_edges(1), sql_flow(), _TYPES, _PATHS, "SELECT gap, seed, path, round(ln(p), 6) AS ln_p FROM paths"))
def walk_paths(spark, sf_dir):
    found = walk.paths(event_flows(spark, sf_dir), _types(spark), 3)
    return found.select("gap", "seed", F.array_join("path", " ").alias("path"), F.round(F.ln("p"), 6).alias("ln_p"))


@query(
    "walk_top_paths",
    with_(SQL_EVENTS, sql_edges(1), sql_flow(), _TYPES, _PATHS, "SELECT gap, seed, path, CAST(r AS INTEGER) AS rank FROM (SELECT *, row_number() OVER (PARTITION BY gap, seed ORDER BY round(ln(p), 9) DESC, path) AS r FROM paths) WHERE r <= 10"),
)
def walk_top_paths(spark, sf_dir):
    return walk.top_paths(event_flows(spark, sf_dir), _types(spark), 3, 10).select("gap", "seed", F.array_join("path", " ").alias("path"), "rank")


@query("walk_sampled", with_(SQL_EVENTS, sql_edges(1), sql_flow(), _TYPES, "SELECT DISTINCT 1 AS gap, s.unit AS seed, f.dst AS node, true AS near FROM seeds s, flow f"))
def walk_sampled(spark, sf_dir):
    """Whether 4000 sampled two-step walks a seed agree with the exact chances within five deviations."""
    f, s = event_flows(spark, sf_dir), _types(spark)
    exact = walk.reach(f, s, 2, "fwd")
    drawn = walk.simulate(f, s, 2, 4000).withColumnRenamed("p", "q")
    near = F.abs(F.coalesce("q", F.lit(0.0)) - F.col("p")) <= 5 * F.sqrt(F.col("p") * (1 - F.col("p")) / 4000)
    return exact.join(drawn, ["gap", "seed", "node"], "left").select("gap", "seed", "node", near.alias("near"))
