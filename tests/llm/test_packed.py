"""Lines of pages are stored and moved packed."""

import pandas as pd
import pytest

from adjwalk.llm import html_text


@pytest.mark.parametrize("lines", [[], [("one", True)], [("-a", False), ("+", True), ("é \x00 b", False)]])
def test_packed_lines_come_back(lines):
    assert html_text.unpack(html_text.pack(lines)) == lines


def test_what_is_stored_and_moved_is_less_than_the_lines(spark, small, monkeypatch):
    made = {}
    keep = lambda df, purpose="cut": (made.__setitem__(purpose, html_text_cut(df, purpose)), made[purpose])[1]
    html_text_cut = html_text.cut
    monkeypatch.setattr(html_text, "cut", keep)
    html_text.query(spark, small)
    stored = made["lines"].toPandas()
    pages = pd.read_parquet(f"{small}/pages.parquet")
    plain = sum(len(t.encode()) for page in pages.html for t, _ in html_text.blocks(page))
    packed = sum(len(x) for c in stored.columns for x in stored[c] if isinstance(x, (bytes, bytearray)))
    assert 0 < packed < plain * 0.6
    assert {c: kind for c, kind in made["lines"].dtypes if kind.startswith("array")} == {"hashes": "array<bigint>"}
