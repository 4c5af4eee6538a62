"""The near-duplicate stage links pairs of likeness 0.80 and more, against brute force."""

from test_file_operators import slow_groups


def test_stage_links_at_80_percent(spark, sf):
    import corpus_pipeline

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    texts = [(r["doc_id"], r["text"]) for r in docs.orderBy("doc_id").collect()]
    base = [f"v{i}" for i in range(120)]
    near = base[:40] + ["x"] + base[41:80] + ["y"] + base[81:]  # 106 of 126 shingles shared: 0.841
    far = base[:30] + ["x"] + base[31:60] + ["y"] + base[61:90] + ["z"] + base[91:]  # 101 of 131: 0.771
    texts += [(10**9 + i, " ".join(t)) for i, t in enumerate((base, near, far))]
    _, root = slow_groups([t for _, t in texts], 80)
    more = spark.createDataFrame([(i, t, "en", "s", len(t)) for i, t in texts[-3:]], "doc_id long, text string, lang string, source string, n_chars long")
    kept = corpus_pipeline.near_dups(spark, docs.select(*corpus_pipeline.COLUMNS).unionByName(more), sf)
    got = {r["doc_id"] for r in kept.collect()}
    assert got == {i for k, (i, _) in enumerate(texts) if root[k] == k}
    assert 10**9 in got and 10**9 + 1 not in got and 10**9 + 2 in got
