"""Line and quality rules act on what they are for, and only on that."""

import random

from graphagg.llm import lines, quality

ONLY = "doc_id long, text string, source string"


def test_common_line_of_a_site_goes(spark):
    """A line on a tenth of the pages goes; lines on up to a twentieth, as ordinary lines have them, stay."""
    rnd = random.Random(2)
    pages = [[f"own {i} {k}" for k in range(8)] for i in range(400)]
    for k in range(40):
        for page in rnd.sample(pages, 2 + min(18, int(rnd.expovariate(0.25)))):
            page.append(f"phrase {k}")
    for page in pages[::10]:
        page.insert(0, "All rights reserved")
    df = spark.createDataFrame([(i, "\n".join(p), "h") for i, p in enumerate(pages)], ONLY)
    kept = {r.doc_id: r.text for r in lines.without_boilerplate(df).collect()}
    assert kept == {i: "\n".join(x for x in p if x != "All rights reserved") for i, p in enumerate(pages)}


def test_copies_are_one_page(spark):
    """A text whose copies are a third of a site keeps its lines."""
    copied = "\n".join(f"body {k}" for k in range(6))
    texts = [copied] * 30 + [f"menu\nown {i}" for i in range(60)]
    df = spark.createDataFrame([(i, t, "h") for i, t in enumerate(texts)], ONLY)
    kept = [r.text for r in lines.without_boilerplate(df).collect()]
    assert sorted(kept) == sorted([copied] * 30 + [f"own {i}" for i in range(60)])


def test_host_verdict_acts(spark):
    """Gross junk goes on a usual host, mild failures only where failures are many, clean documents never."""
    clean = lambda i: " ".join(f"word{i}x{k}" for k in range(80))
    kinds = {"clean": lambda i: clean(i), "mild": lambda i: clean(i) + " #" * 14, "gross": lambda i: clean(i) + " ###" * 60}
    rows = []
    for h in range(10):
        worse = h == 0
        rows += [(f"h{h}", kind) for kind, n in (("clean", 80 - 15 * worse), ("mild", 3 + 20 * worse), ("gross", 3)) for _ in range(n)]
    df = spark.createDataFrame([(i, kinds[kind](i), h) for i, (h, kind) in enumerate(rows)], ONLY)
    judged = {r.doc_id: r for r in quality.judge(df).collect()}
    assert all(r.soft_failed == (rows[i][1] != "clean") and not r.base_failed for i, r in judged.items())
    want = {i for i, (h, kind) in enumerate(rows) if kind == "clean" or kind == "mild" and h != "h0"}
    assert {i for i, r in judged.items() if r.kept} == want == {r.doc_id for r in quality.good(df).collect()}
