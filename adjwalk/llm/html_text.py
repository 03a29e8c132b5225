"""Operator 7: main text of web pages by differencing pages whose urls are nearest.

1. Blocks. A page is read once into lines, one a block element, with character references decoded
   and white space joined. Elements that are never the article by their own name or label (menus,
   headers, footers, asides, forms, adverts, notices, comments, scripts, styles) are passed over.
2. Pairs. Ids and paths of all pages are sorted by host and path in ranges of like size, so a host
   with a third of all pages fills many tasks. A page is paired with the nearest before it and the
   nearest after it on its host; pages with the very same lines are stepped over, since a copy tells no
   template. Ends of ranges meet once more. `partner_id` is the one of the two that shares more of the path.
3. Differences. The page's lines are aligned with each partner's by their longest common subsequence; lines that
   either shares are template and deleted. A page that declares its article (`article`, `main`) keeps the lines
   declared, shared or not, because passages that two articles share are text of both, and loses
   all others, unless what the difference leaves outside is more than TEASER times as long: then the declared
   element is a card, and the lines outside that are not shared stay too.

Edge cases: null, empty and blank pages give an empty text; unclosed and stray tags end with
their parent; a null url is a host of its own with an empty path; a page alone on its host, or with
copies alone, has no partner and keeps all its blocks; pages with equal urls or ids are rows of
their own; an empty table gives no rows; extra columns are left out.
"""

from __future__ import annotations

import bz2
import html as entities
import os
import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from adjwalk.llm.tables import cut, table, width

_TOKEN = re.compile(r"<!--.*?(?:-->|\Z)|<(/?)([a-zA-Z][a-zA-Z0-9:-]*)((?:[^<>\"']|\"[^\"]*\"|'[^']*')*)>|<[!?][^>]*>", re.S)
_ATTRIBUTE = re.compile(r"([a-zA-Z-]+)\s*=\s*(\"[^\"]*\"|'[^']*'|[^\s\"'>]+)")
# Fixed lists: element names and label words.
RAW = frozenset("script style noscript template textarea title iframe svg math object canvas audio video select option button".split())
NEVER = frozenset("head nav header footer aside form menu dialog".split())
VOID = frozenset("area base br col embed hr img input link meta param source track wbr".split())
BLOCKS = frozenset(
    "address article blockquote body center dd details div dl dt fieldset figcaption figure h1 h2 h3 h4 h5 h6 hr html li main ol p pre section summary table tbody td tfoot th thead tr ul caption nav header footer aside form menu dialog head".split()
)
LABELS = frozenset(
    "ad ads advert adverts advertisement advertising sponsor sponsored promo promotion banner cookie cookies consent notice notices gdpr popup modal overlay newsletter subscribe signup sidebar sidebars side widget widgets menu nav navbar navigation breadcrumb breadcrumbs footer header masthead topbar comment comments disqus reply replies respond related recommended recommendations share sharing social pagination pager toolbar login search alert".split()
)
ROLES = frozenset("navigation banner contentinfo complementary search dialog alert alertdialog form menu menubar toolbar".split())
TEASER = 2
_OWN_HEAD = frozenset("article post entry story content title main".split())


def _passed(name: str, attributes: str, declared: bool) -> bool:
    if name in NEVER:
        return not (name == "header" and declared)
    if "=" not in attributes and "hidden" not in attributes:
        return False
    for key, value in _ATTRIBUTE.findall(attributes):
        key, value = key.lower(), value.strip("\"'").lower()
        if key == "role" and value in ROLES or key == "aria-hidden" and value == "true":
            return True
        if key == "style" and re.search(r"display\s*:\s*none", value):
            return True
        if key in ("class", "id"):
            for label in value.split():
                words = set(re.split(r"[-_]+", label))
                if words & LABELS and not (words & _OWN_HEAD and words & {"header", "side"}):
                    return True
    return bool(re.search(r"(?:^|\s)hidden(?:\s|$|=)", attributes))


def blocks(page: str | None) -> list[tuple[str, bool]]:
    """(text, declared) of each block with text, in page order."""
    page = page or ""
    out: list[tuple[str, bool]] = []
    stack: list[tuple[str, bool, bool]] = []  # name, passed over, inside a declared article
    held: list[str] = []
    at, end = 0, len(page)

    def flush(declared: bool) -> None:
        if held:
            text = " ".join(entities.unescape("".join(held)).split())
            held.clear()
            if text:
                out.append((text, declared))

    while at < end:
        token = _TOKEN.search(page, at)
        over, declared = (stack[-1][1], stack[-1][2]) if stack else (False, False)
        stop = token.start() if token else end
        if stop > at and not over:
            held.append(page[at:stop])
        if token is None:
            break
        at = token.end()
        name = (token[2] or "").lower()
        if not name:
            continue
        if token[1]:
            if any(x[0] == name for x in stack):
                while True:
                    top = stack.pop()
                    if top[0] in BLOCKS and not top[1]:
                        flush(top[2])
                    if top[0] == name:
                        break
            elif name in BLOCKS and not over:
                flush(declared)
            continue
        if name in RAW:
            close = re.compile(rf"</{re.escape(name)}\s*>", re.I).search(page, at)
            if not token[0].endswith("/>"):
                at = close.end() if close else (end if name in ("script", "style", "textarea", "title") else at)
            continue
        if name in ("br", "hr") or name in VOID:
            if not over and name == "br":
                held.append(" ")
            elif not over and name == "hr":
                flush(declared)
            continue
        if name in BLOCKS:
            if not over:
                flush(declared)
            if name in ("p", "li", "dt", "dd", "tr", "td", "th", "h1", "h2", "h3", "h4", "h5", "h6"):
                same = {"p"} if name not in ("li", "dt", "dd", "td", "th", "tr") else {"p", name} | ({"td", "th"} if name in ("td", "th", "tr") else set()) | ({"dt", "dd"} if name in ("dt", "dd") else set())
                for k in range(len(stack) - 1, max(-1, len(stack) - 8), -1):  # formatting elements do not keep a paragraph open
                    if stack[k][0] in same:
                        del stack[k:]
                        break
                    if stack[k][0] in BLOCKS:
                        break
                over, declared = (stack[-1][1], stack[-1][2]) if stack else (False, False)
        inside = declared or name in ("article", "main") or "role" in token[3] and bool(re.search(r"role\s*=\s*[\"']?main\b", token[3], re.I))
        if not token[3].endswith("/") or name not in ("span", "a", "i", "b"):
            stack.append((name, over or _passed(name, token[3], declared), inside))
    flush(stack[-1][2] if stack else False)
    return out


def _hashes(lines: list[str]) -> np.ndarray:
    return np.array([xxhash.xxh3_64_intdigest(x) for x in lines], np.uint64).view(np.int64)


def _rows(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Lengths of the longest common subsequences of a and each beginning of b."""
    row = np.zeros(len(b) + 1, np.int32)
    for x in a:
        row[1:] = np.maximum.accumulate(np.maximum(row[1:], row[:-1] + (b == x)))
    return row


def common(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Mask of a longest common subsequence of a and b in a, by halving: memory grows with the lengths, not their product."""
    mask = np.zeros(len(a), bool)
    work = [(0, len(a), 0, len(b))]
    while work:
        lo, hi, left, right = work.pop()
        while lo < hi and left < right and a[lo] == b[left]:
            mask[lo] = True
            lo, left = lo + 1, left + 1
        while lo < hi and left < right and a[hi - 1] == b[right - 1]:
            mask[hi - 1] = True
            hi, right = hi - 1, right - 1
        if lo >= hi or left >= right:
            continue
        part = b[left:right]
        place = lo + np.flatnonzero(np.isin(a[lo:hi], part))
        if len(place) < 2:
            mask[place] = True
            continue
        mid = (lo + hi) // 2
        best = int(np.argmax(_rows(a[lo:mid], part) + _rows(a[mid:hi][::-1], part[::-1])[::-1]))
        work += [(lo, mid, left, left + best), (mid, hi, left + best, right)]
    return mask


def difference(lines: list[tuple[str, bool]], own: np.ndarray, partners: list[np.ndarray]) -> tuple[list[str], int]:
    """Lines of the article, and how many lines the partners share."""
    declared = np.array([d for _, d in lines], bool)
    shared = np.zeros(len(lines), bool)
    for other in partners:
        if len(lines) and len(other):
            shared |= common(own, other)
    keep = ~shared
    if declared.any():
        size = np.array([len(t) for t, _ in lines])
        teaser = TEASER * size[declared].sum() < size[~declared & keep].sum()
        keep = declared | keep if teaser else declared
    elif not keep.any():  # all its lines are other pages' too: there is no template to tell
        keep[:] = True
    return [text for (text, _), k in zip(lines, keep) if k], int(shared.sum())


def pack(lines: list[tuple[str, bool]]) -> bytes:
    """Lines of a page, compressed (by bz2, an eighth less than zlib on texts this short): a line never holds a newline, and its first character tells whether it is declared."""
    return bz2.compress("\n".join("-+"[d] + t for t, d in lines).encode(), 1)


def unpack(packed: bytes) -> list[tuple[str, bool]]:
    whole = bz2.decompress(packed).decode()
    return [(x[1:], x[0] == "+") for x in whole.split("\n")] if whole else []


def _parsed(batches):
    """Each page's lines, packed, and their hashes."""
    for batch in batches:
        found = [blocks(page) for page in batch.column(4).to_pylist()]
        packed = pa.array([pack(x) for x in found], pa.binary())
        hashes = pa.array([_hashes([t for t, _ in x]) for x in found], pa.list_(pa.int64()))
        yield pa.RecordBatch.from_arrays([*[batch.column(k) for k in range(4)], packed, hashes], ["page_id", "url", "host", "path", "packed", "hashes"])


def _shared(a: str, b: str) -> int:
    return len(os.path.commonprefix((a, b)))


def _neighbours(batches):
    """Of pages in order of host and path: the nearest on either side with other lines, what the paths share, and whether the page stands at an end of this range."""
    batches = [b for b in batches if len(b)]
    if not batches:
        return
    held = pa.Table.from_batches(batches)
    n = len(held)
    rows, host, path, same = held["row"].to_numpy(), held["host"].to_pylist(), held["path"].to_pylist(), held["same"].to_numpy()
    new = np.array([True, *[host[k] != host[k - 1] or same[k] != same[k - 1] for k in range(1, n)]])
    first = np.maximum.accumulate(np.where(new, np.arange(n), 0))
    last = np.append(np.flatnonzero(new)[1:], n)[np.cumsum(new) - 1]  # past the run of copies
    out = [held["row"].combine_chunks()]
    for other in (first - 1, last):
        inside = [0 <= o < n and host[o] == h for o, h in zip(other.tolist(), host)]
        share = np.array([_shared(path[k], path[other[k]]) if ok else -1 for k, ok in enumerate(inside)])
        out += [pa.array(rows[np.clip(other, 0, n - 1)], mask=share < 0), pa.array(share)]
    out += [*[held[c].combine_chunks() for c in ("host", "path", "same")], pa.array((first == 0) | (last == n))]
    yield pa.RecordBatch.from_arrays(out, ["row", "before", "before_share", "after", "after_share", "host", "path", "same", "edge"])


NEAR = "row long, before long, before_share long, after long, after_share long, host string, path string, same long, edge boolean"


def partners(pages: DataFrame) -> DataFrame:
    """pages(row, host, path, same) -> row, partner, share: the nearest before and after by path on the host whose `same` differs.

    A range's first and last pages, and the copies that reach its ends (one of each kind goes on), meet those of the
    other ranges in a second pass.
    """
    order = ["host", "path", "row"]
    sorted_ = lambda df, n: df.select("row", "host", "path", "same").repartitionByRange(n, *order).sortWithinPartitions(*order).mapInArrow(_neighbours, NEAR)
    inside = cut(sorted_(pages, width(pages.sparkSession)), "pairs")
    ends = inside.where("edge")
    # Of the copies at one end the first and the last in order stand for all: at most four pages a range.
    kinds = ends.groupBy("host", "same").agg(F.min(F.struct("path", "row")).alias("x"), F.max(F.struct("path", "row")).alias("y"))
    few = kinds.select("host", "same", F.explode(F.array_distinct(F.array("x", "y"))).alias("z")).select("z.row", "host", "z.path", "same")
    best = [F.max_by(side, f"{side}_share").alias(side) for side in ("before", "after")] + [F.max(f"{side}_share").alias(f"{side}_share") for side in ("before", "after")]
    met = sorted_(few, 1).groupBy("host", "same").agg(*best)
    columns = ["row", "before", "before_share", "after", "after_share"]
    found = inside.select(*columns).unionByName(ends.select("row", "host", "same").join(met, ["host", "same"]).select(*columns)).groupBy("row").agg(*best)
    two = F.array(*[F.struct(F.col(side).alias("partner"), F.col(f"{side}_share").alias("share")) for side in ("before", "after")])
    return found.select("row", F.explode(two).alias("x")).where("x.partner is not null").select("row", "x.partner", "x.share")


def _differ(batches):
    for batch in batches:
        texts, counts, shared = [], [], []
        for packed, other in zip(batch.column(2).to_pylist(), batch.column(3).to_pylist()):
            lines = unpack(packed)
            kept, n = difference(lines, _hashes([t for t, _ in lines]), [np.array(x, np.int64) for x in other or []])
            texts.append("\n".join(kept))
            counts.append(len(lines))
            shared.append(n)
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(texts, pa.string()), batch.column(4), pa.array(counts, pa.int64()), pa.array(shared, pa.int64())], ["page_id", "url", "text", "partner_id", "n_lines", "n_shared"])


def extract(pages: DataFrame) -> DataFrame:
    """pages(page_id, url, html) -> page_id, url, text, n_chars, and partner_id, n_lines, n_shared.

    Pages are read once; their lines are stored and move packed, and of a partner only the hashes of its lines move.
    """
    url = F.coalesce("url", F.lit(""))
    host = F.lower(F.regexp_extract(url, r"://([^/?#]*)", 1)).alias("host")
    path = F.regexp_extract(url, r"://[^/?#]*([^?#]*)", 1).alias("path")
    plain = pages.select(F.col("page_id").cast("long").alias("page_id"), "url", host, path, "html")
    parsed = plain.mapInArrow(_parsed, "page_id long, url string, host string, path string, packed binary, hashes array<long>")
    parsed = cut(parsed.withColumn("row", F.monotonically_increasing_id()), "lines")
    pairs = partners(parsed.select("row", "host", "path", F.xxhash64("hashes").alias("same")))
    other = pairs.join(parsed.select(F.col("row").alias("partner"), F.col("hashes").alias("theirs"), F.col("page_id").alias("partner_id")), "partner")
    other = other.groupBy("row").agg(F.collect_list("theirs").alias("theirs"), F.max_by("partner_id", F.struct("share", -F.col("partner"))).alias("partner_id"))
    both = parsed.join(other, "row", "left").select("page_id", "url", "packed", "theirs", "partner_id")
    texts = both.mapInArrow(_differ, "page_id long, url string, text string, partner_id long, n_lines long, n_shared long")
    return texts.select("page_id", "url", "text", F.char_length("text").cast("long").alias("n_chars"), "partner_id", "n_lines", "n_shared")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extract(table(spark, sf_dir, "pages").select("page_id", "url", "html"))


ORACLE = None
