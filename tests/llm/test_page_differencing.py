"""Page differencing beside main lines, and over runs of copies."""

import random

from tidemark.llm import htmltext

line = lambda *x: "".join(f"<div>{t}</div>" for t in x)


def test_body_lines_stay_beside_main_ones(spark):
    page = lambda n, *cards: line("Top") + f"<article><p>Story {n}</p><p>Both</p></article>" + line(*cards, "End") + "<nav>Menu</nav>"
    data = [(1, "http://a/1", page(1, "Card 1")), (2, "http://a/2", page(2, "Card 2", "Card 3")), (3, "http://a/3", page(3))]
    pages = spark.createDataFrame(data, "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in htmltext.extract(pages).collect()}
    assert got == {1: "Story 1\nBoth\nCard 1", 2: "Story 2\nBoth\nCard 2\nCard 3", 3: "Story 3\nBoth"}


def test_copies_are_passed_over(spark):
    data = [(i, f"http://a/{i}", line("Top", t, "End")) for i, t in enumerate(("A", "A", "A", "B", "B", "C"))] + [(9, "http://b/", line("Top", "D")), (10, "http://b/x", line("Top", "D"))]
    pages = spark.createDataFrame(data, "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in htmltext.extract(pages).collect()}
    assert got == {0: "A", 1: "A", 2: "A", 3: "B", 4: "B", 5: "C", 9: "Top\nD", 10: "Top\nD"}


def test_nearest_pages_equal_a_plain_search(spark):
    rng = random.Random(1)
    data = [(k, k, f"http://{rng.choice('abc')}/{k:03}", rng.choice((1, 1, 1, 2, 3))) for k in range(120)] + [(k, k, f"http://d/{k}", 1) for k in range(200, 240)]
    want = {}
    for k, _, url, same in data:
        own = sorted((u, j, s) for j, _, u, s in data if u[7] == url[7])
        at = own.index((url, k, same))
        near = [j for _, j, s in own[:at][::-1] + own[at:] if s != same]
        if near:
            want[k] = near[0]
    df = spark.createDataFrame(data, "k long, page_id long, url string, same long")
    before = spark.conf.get("spark.sql.shuffle.partitions")
    for n in ("1", "13"):
        spark.conf.set("spark.sql.shuffle.partitions", n)
        spark.conf.set("spark.sql.adaptive.coalescePartitions.enabled", "false")
        try:
            assert {r["k"]: r["near"] for r in htmltext.nearest_pages(df).collect()} == want
        finally:
            spark.conf.set("spark.sql.shuffle.partitions", before)
            spark.conf.unset("spark.sql.adaptive.coalescePartitions.enabled")
