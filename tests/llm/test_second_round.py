"""Cases of token counts, pieces, languages and near duplicates that other files leave out, against the libraries and plain loops."""

import itertools
import random

import numpy as np
from tidemark import _tokenizer_assets
import pytest
import sentencepiece
from tokenizers import Tokenizer

from tidemark.llm import langid, neardup, pieces, tokencount


def frame(spark, texts, ids=None):
    return spark.createDataFrame([((ids or range(len(texts)))[i], t, "x", 1) for i, t in enumerate(texts)], "doc_id long, text string, n_bytes string, word int")


def test_token_counts_of_controls_repeats_and_long_words(spark):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    lib, rng = Tokenizer.from_file(path), random.Random(3)
    texts = ["".join(rng.choices("ab \x1c\x1d\x1f\x85 \t\n'.!1²½Ⅳé中_", k=60)) for _ in range(60)] + ["x" * 70_000, "same text", "same text"]
    got = {r["doc_id"]: r["n_tokens"] for r in tokencount.token_counts(frame(spark, texts), path).collect()}
    assert got == {i: len(lib.encode(t, add_special_tokens=False).ids) for i, t in enumerate(texts)}
    assert tokencount.token_counts(frame(spark, ["a", "a"], [None, None]), path).count() == 2


def test_frequent_words_come_from_all_documents(spark, monkeypatch):
    texts = ["rare" + str(i) for i in range(50)] + ["common words"] * 200
    monkeypatch.setattr(tokencount, "FREQUENT", tokencount.GROUPS)
    found = tokencount.frequent_lengths(frame(spark, texts).repartition(7), _tokenizer_assets.path("byte_bpe_50k.json"))
    assert {"common", " words"} <= set(found)


def test_a_full_cache_counts_alike(monkeypatch):
    own = tokencount.Counts(_tokenizer_assets.path("byte_bpe_50k.json"), {"the": 1})
    text = " ".join(f"word{i} the" for i in range(50))
    want = own.count(text)
    monkeypatch.setattr(tokencount, "CACHE", 3)
    small = tokencount.Counts(_tokenizer_assets.path("byte_bpe_50k.json"), {"the": 1})
    assert small.count(text) == want and len(small.lengths) <= 5 and small.lengths["the"] == 1


def test_pieces_of_all_texts_and_commits(spark, sf, monkeypatch):
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    lib, own = sentencepiece.SentencePieceProcessor(model_file=path), pieces.Pieces(open(path, "rb").read())
    texts = [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    spans = 0
    for t in texts:
        assert list(own.encode(t)) == lib.encode(t or "")
        spans += sum(map(len, own.committed(own.normal(t or ""))))
    assert spans > 10 * len(texts) and len(own.spans) > len(texts)
    long = "".join(random.Random(1).choices("abcdefgh", k=20_000))
    assert list(own.encode(long)) == lib.encode(long) and own.met > 100
    monkeypatch.setattr(pieces, "BLOCK", 7)
    monkeypatch.setattr(pieces, "CACHE", 50)
    again = pieces.Pieces(open(path, "rb").read())
    assert all(list(again.encode(t)) == lib.encode(t or "") for t in texts[:40])
    out = pieces.round_trips(frame(spark, ["twice", "twice"], [None, None]), path)
    assert out.count() == 2 and out.select("ids_sha256").distinct().count() == 1
    assert pieces.round_trips(frame(spark, ["x"]).limit(0), path).count() == 0


def test_commit_boundaries_are_those_no_piece_steps_over():
    own = pieces.Pieces(open(_tokenizer_assets.path("piece_bpe_32k.model"), "rb").read())
    text = own.normal("It's 3,5 naïve ▁ tests.\n\tEnd—中文!!")
    ends = set(itertools.accumulate(len(s) for part in own.committed(text) for s in part))
    within = {a + k for a in range(len(text)) for n in range(2, own.max_piece + 1) if text[a : a + n] in own.ids and a + n <= len(text) for k in range(1, n)}
    assert not ends & within and "".join(s for part in own.committed(text) for s in part) == text


def best_path(scores, switch):
    """Greatest total by dynamic programming over all pairs of languages."""
    v = scores[0].tolist()
    for row in scores[1:].tolist():
        v = [max(v[j] - (switch if j != i else 0) for j in range(len(v))) + row[i] for i in range(len(v))]
    return max(v)


def test_language_path_is_the_best_one():
    model, rng = langid.Model({x: {x * 3: 5} for x in "abc"}), np.random.default_rng(2)
    for n in (1, 2, 9, 60):
        for _ in range(40):
            scores = np.round(-rng.exponential(4, (n, 3)) * rng.integers(0, 2, (n, 3)), 3)
            path = model.path(scores)
            total = scores[np.arange(n), path].sum() - langid.SWITCH * (np.diff(path) != 0).sum()
            assert total == pytest.approx(best_path(scores, langid.SWITCH))


def test_language_ties_and_texts_without_letters(spark):
    m = langid.fit(spark.createDataFrame([(1, "same words here", "b"), (2, "same words here", "a")], "doc_id long, text string, lang string"))
    assert m.predict("same words here") == ("a", 1.0)
    assert m.predict("́́ 12") == ("und", 0.0) and m.spans("́ 1") == [] and m.predict("") == ("und", 0.0)


def test_jobs_hold_all_pairs_of_different_label(spark):
    rng = random.Random(6)
    rows = [(k, t, t if rng.random() < 0.4 else 900 + k % 2) for k in range(6) for t in rng.sample(range(60), (2, 5, 30, 45, 50, 60)[k])]
    for block in (4, 16, 100):
        own = spark.createDataFrame(rows, "key long, tag long, label long")
        held = {}
        for r in neardup.jobs(own, block).collect():
            held.setdefault(r["job"], set()).add(r["tag"])
        together = {p for x in held.values() for p in itertools.combinations(sorted(x), 2)}
        want = {tuple(sorted((a[1], b[1]))) for a, b in itertools.combinations(rows, 2) if a[0] == b[0] and a[2] != b[2]}
        assert want <= together and max(map(len, held.values())) <= max(2 * block + 60, 4)


def test_near_copies_are_found(spark):
    """Recall over many planted pairs of likeness 0.80 and more."""
    rng, texts = random.Random(8), []
    for _ in range(150):
        base = [f"v{rng.randrange(10**9)}" for _ in range(200)]
        copy = list(base)
        for i in rng.sample(range(200), rng.randint(1, 4)):
            copy[i] = "new"
        texts += [" ".join(base), " ".join(copy)]
    got = {r["doc_id"]: r["component_id"] for r in neardup.near_duplicates(frame(spark, texts), percent=80).collect()}
    from tidemark.llm.shingles import shingle_set

    for i in range(0, len(texts), 2):
        a, b = shingle_set(texts[i]), shingle_set(texts[i + 1])
        both = np.intersect1d(a, b).size
        assert (got[i] == got[i + 1]) == (100 * both >= 80 * (len(a) + len(b) - both))


def test_pipeline_of_odd_rows(spark, sf):
    import corpus_pipeline

    text = "the cat and the dog went home to the house of the old man by the river"
    rows = [(1, text, "en", "s", 1, "x"), (1, text, "en", "s", 1, "x"), (2, None, None, None, None, None), (None, text + " again", None, "s", 1, "x"), (3, "", "en", "s", 0, "x"), (4, "x" * 30_000 + " le chat", "fr", "s", 1, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long, ids string")
    for some, want in ((docs, {1, 4}), (docs.limit(0), set())):
        for name, stage in corpus_pipeline.STAGES:
            some = stage(spark, some, sf)
            if name != "pieces":
                assert some.columns == list(corpus_pipeline.COLUMNS)
        assert {r["doc_id"] for r in some.collect()} - {None} == want
