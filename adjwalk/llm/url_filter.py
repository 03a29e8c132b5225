"""Operator 10: URL rules by a trie over reversed host labels, then path segments.

The rule list is broadcast: it is given by the caller and refused beyond `limit` rules, so its
size is bounded whatever the table holds. The walk goes down the host labels from the right; at
each node that ends a rule's host it goes on through the path segments, keeping the deepest rule
that fits: host labels count before path bytes, and of two rules with one host and path, the last
given wins. A url that no rule fits gets the `default` verdict.

Edge cases: a null url or one without `://` has empty host and path and gets the default; an
empty table gives no rows; repeated rows are judged alike; extra columns play no part in `query`
and are kept by `filter_urls`.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from adjwalk.llm.tables import table

RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
LIMIT = 1_000_000
_ASCII_LOWER = {c: c + 32 for c in range(65, 91)}


@dataclass
class _Path:
    whole: dict = field(default_factory=dict)  # segment followed by a slash -> node
    part: dict = field(default_factory=dict)  # start of a segment -> rule that ends there


@dataclass
class _Host:
    below: dict = field(default_factory=dict)
    path: _Path | None = None


class UrlTrie:
    def __init__(self, rules=RULES, limit: int = LIMIT):
        rules = list(rules)
        if len(rules) > limit:
            raise ValueError(f"{len(rules)} rules; the broadcast trie takes {limit}")
        self.root = _Host()
        for verdict, host, path in rules:
            node = self.root
            for label in reversed(host.split(".")):
                node = node.below.setdefault(label, _Host())
            node.path = node.path or _Path()
            at, segments = node.path, path.split("/")
            for segment in segments[:-1]:
                at = at.whole.setdefault(segment, _Path())
            at.part[segments[-1]] = (f"{host}{path}", verdict)

    def match(self, host: str, path: str) -> tuple[str, str] | None:
        found, node = None, self.root
        for label in reversed(host.split(".")):
            node = node.below.get(label)
            if node is None:
                break
            if node.path is not None:
                found = self._along(node.path, path) or found
        return found

    @staticmethod
    def _along(at: _Path, path: str) -> tuple[str, str] | None:
        found, rest = None, path
        while at is not None:
            segment, slash, after = rest.partition("/")
            fits = [p for p in at.part if segment.startswith(p)] if len(at.part) < 8 else [segment[:n] for n in range(len(segment) + 1) if segment[:n] in at.part]
            if fits:
                found = at.part[max(fits, key=len)]
            at, rest = (at.whole.get(segment), after) if slash else (None, "")
        return found


def split_url(url: str | None) -> tuple[str, str]:
    _, mark, rest = (url or "").partition("://")
    if not mark:
        return "", ""
    cut = min((i for i in (rest.find("/"), rest.find("?"), rest.find("#")) if i >= 0), default=len(rest))
    path = rest[cut:]
    end = min((i for i in (path.find("?"), path.find("#")) if i >= 0), default=len(path))
    return rest[:cut].translate(_ASCII_LOWER), path[:end]


def _judge(trie, default: str):
    def run(batches):
        for batch in batches:
            hosts, paths, rules, verdicts = [], [], [], []
            for url in batch.column("url").to_pylist():
                host, path = split_url(url)
                hit = trie.value.match(host, path)
                hosts.append(host)
                paths.append(path)
                rules.append(hit and hit[0])
                verdicts.append(hit[1] if hit else default)
            made = [pa.array(x, pa.string()) for x in (hosts, paths, rules, verdicts)]
            yield pa.RecordBatch.from_arrays([batch.column("page_id"), *made], ["page_id", "host", "path", "rule", "verdict"])

    return run


def judge(pages: DataFrame, rules=RULES, default: str = "allow") -> DataFrame:
    """pages(page_id, url) -> page_id, host, path, rule, verdict."""
    trie = pages.sparkSession.sparkContext.broadcast(UrlTrie(rules))
    return pages.selectExpr("cast(page_id as long) as page_id", "url").mapInArrow(_judge(trie, default), "page_id long, host string, path string, rule string, verdict string")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judge(table(spark, sf_dir, "pages"))


ORACLE = r"""
WITH u AS (
  SELECT page_id,
         translate(coalesce(regexp_extract(url, '://([^/?#]*)', 1), ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS host,
         coalesce(regexp_extract(url, '://[^/?#]*([^?#]*)', 1), '') AS path
  FROM pages
), r AS (
  SELECT *, '.' || host AS dotted FROM u
), m AS (
  SELECT page_id, host, path,
         CASE WHEN ends_with(dotted, '.example.net') AND starts_with(path, '/en/') THEN 'example.net/en/'
              WHEN ends_with(dotted, '.net') AND starts_with(path, '/') THEN 'net/'
              WHEN ends_with(dotted, '.example.com') AND starts_with(path, '/de/') THEN 'example.com/de/'
              WHEN ends_with(dotted, '.org') AND starts_with(path, '/fr/') THEN 'org/fr/' END AS rule
  FROM r
)
SELECT page_id, host, path, rule,
       CASE WHEN rule IN ('net/', 'example.com/de/') THEN 'block' ELSE 'allow' END AS verdict
FROM m
"""
