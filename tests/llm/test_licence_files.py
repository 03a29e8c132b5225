"""Whole licence files and real paths."""

import math
import re
from collections import Counter

import pytest
from pyspark.sql import functions as F

from adjwalk.llm import license_scan


def test_licence_files_are_compared_as_a_whole(spark):
    texts = dict(license_scan.TEXTS)
    files = [
        (1, "p/LICENSE", "The text of it\n\nCopyright (c) 1999 somebody\n\n" + texts["MIT"]),
        (2, "p/src/a.py", "print(1)"),
        (3, "p/vendor/COPYING.txt", "Copyright 2001 others. All rights reserved.\n" + texts["BSD-3-Clause"]),
        (4, "p/vendor/x/b.c", "int x;"),
        (5, "p/vendor/y/licence-two", texts["BSD-2-Clause"]),
        (6, "p/vendor/y/c.c", "// Released under the MIT License\nint y;"),
        (7, "q/LICENSE", "nothing of the kind"),
        (8, "q/d.c", None),
        (9, None, texts["ISC"]),
        (10, "r/licenses.md", texts["Zlib"]),
    ]
    df = license_scan.placed(spark.createDataFrame(files, "id long, path string, text string"))
    got = {r["id"]: (r["licence"], r["how"]) for r in license_scan.scan(df).collect()}
    assert got == {
        1: ("MIT", "header"), 2: ("MIT", "inherited"), 3: ("BSD-3-Clause", "header"), 4: ("BSD-3-Clause", "inherited"), 5: ("BSD-2-Clause", "header"), 6: ("MIT", "header"), 7: (None, None), 8: (None, None), 9: (None, None), 10: (None, None),
    }


def test_cosines_of_files_equal_the_definition(spark):
    files = [(k, text[: len(text) * (4 + k) // 9] + " words of its own" * k) for k, (_, text) in enumerate(license_scan.TEXTS)]
    got = {r["id"]: (r["licence"], r["cosine"]) for r in license_scan.file_licences(spark.createDataFrame(files, "id long, text string"), least=0.0).collect()}
    words = {k: Counter(re.findall(license_scan.TOKEN, t.lower())) for k, t in files}
    idf = lambda t: math.log((1 + len(files)) / (1 + sum(t in w for w in words.values()))) + 1
    known = {n: Counter(re.findall(license_scan.TOKEN, t.lower())) for n, t in license_scan.TEXTS}
    in_one = {t for w in known.values() for t in w}
    weight = lambda t: idf(t) if t in in_one else math.log(1 + len(files)) + 1
    size = lambda w: math.sqrt(sum((n * weight(t)) ** 2 for t, n in w.items()))
    for k, w in words.items():
        cosines = {n: sum(w[t] * c[t] * weight(t) ** 2 for t in c) / (size(w) * size(c)) for n, c in known.items()}
        best = max(cosines, key=cosines.get)
        assert got[k] == (best, pytest.approx(cosines[best], abs=2e-6))


def test_no_licence_files(spark):
    none = spark.createDataFrame([], "id long, path string, text string")
    assert license_scan.scan(license_scan.placed(none)).count() == 0
    blank = license_scan.placed(spark.createDataFrame([(1, "a/LICENSE", None), (1, "a/LICENSE", ""), (2, "a/b", "x")], "id long, path string, text string"))
    assert blank.where(F.col("is_licence_file")).count() == 2
    assert [r["licence"] for r in license_scan.scan(blank.dropDuplicates(["id"])).collect()] == [None, None]


def test_query_has_no_stage_that_changes_nothing(spark, small, monkeypatch):
    """The documents have no file names, so the query compares no licence files as a whole and doesn't look for any."""
    monkeypatch.setattr(license_scan, "file_licences", None)
    monkeypatch.setattr(license_scan, "scan", None)
    assert license_scan.query(spark, small).count() == spark.read.parquet(f"{small}/documents.parquet").count()
