"""Token counts, pieces, archives, page text and languages against libraries and brute force."""

import io
import random
import zipfile

from tidemark import _tokenizer_assets
import pytest
import sentencepiece
from tokenizers import Tokenizer

from tidemark.llm import htmltext, langid, neardup, pieces, shingles, tokencount, warc
from tidemark.llm.queries import queries

ODD = [None, "", " ", "a", "  a  b ", "\n\n x\t\r\n", "日本語のテキスト🙂🙂", "a" * 3000, "<|endoftext|>x<|endoftext|><|endoftext|>", "it's 'll 12345 ...!!! ", "▁a▁b", "é́ ﬁ\u200b\xa0\u3000", "ababab" * 400 + " tail", "\x00\x01"]


def frame(spark, texts):
    return spark.createDataFrame([(i, t, "x", "y") for i, t in enumerate(texts)], "doc_id long, text string, ids string, n_ids string")


def test_token_counts_are_the_library_s(spark, sf):
    path = _tokenizer_assets.path("byte_bpe_50k.json")
    lib = Tokenizer.from_file(path)
    texts = ODD + [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    got = {r["doc_id"]: (r["n_bytes"], r["n_tokens"], r["over_limit"]) for r in tokencount.token_counts(frame(spark, texts), path).collect()}
    n = [len(lib.encode(t or "", add_special_tokens=False).ids) for t in texts]
    assert got == {i: (len((t or "").encode()), k, k > 1024) for i, (t, k) in enumerate(zip(texts, n, strict=True))}
    assert tokencount.token_counts(frame(spark, texts).limit(0), path).count() == 0
    other = _tokenizer_assets.path("word_bpe_49k.json")
    lib = Tokenizer.from_file(other)
    assert [r["n_tokens"] for r in tokencount.token_counts(frame(spark, ODD), other).orderBy("doc_id").collect()] == [len(lib.encode(t or "", add_special_tokens=False).ids) for t in ODD]


def test_pieces_are_the_library_s(spark, sf):
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    own, lib = pieces.load(path), sentencepiece.SentencePieceProcessor(model_file=path)
    for t in ODD + [r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").limit(60).collect()]:
        want = lib.encode(t or "")
        assert list(own.encode(t)) == want
        assert [n for p in own.segments(own.normal(t or "")) for n in own.piece_ids(p)] == want
        assert own.decode(want) == lib.decode(want)
    out = pieces.round_trips(frame(spark, ODD), path)
    assert out.where("NOT round_trip").count() == 0 and out.count() == len(ODD)
    coded = pieces.encode(frame(spark, ODD), path)
    assert coded.columns == ["doc_id", "text", "ids", "n_ids"]
    assert {r["doc_id"]: r["text"] for r in pieces.decode(coded, path).collect()} == {i: (t or "").replace("▁", " ") for i, t in enumerate(ODD)}


def varint(n):
    return bytes([n]) if n < 128 else bytes([n & 127 | 128]) + varint(n >> 7)


def unigram(vocab):
    import struct

    field = lambda n, kind, body: varint(n << 3 | kind) + body
    raw = b""
    for p, s, k in [("<unk>", 0.0, 2), *((p, s, 1) for p, s in vocab.items())]:
        m = field(1, 2, varint(len(p.encode())) + p.encode()) + field(2, 5, struct.pack("<f", s)) + field(3, 0, varint(k))
        raw += field(1, 2, varint(len(m)) + m)
    return pieces.Pieces(raw + field(2, 2, b"\x02\x18\x01"))


def test_streaming_viterbi_equals_the_whole_text(monkeypatch):
    rng = random.Random(4)
    vocab = {"".join(rng.choices("abc", k=rng.randint(1, 5))): -rng.random() * 6 for _ in range(40)} | {c: -7.0 for c in "abc"}
    m = unigram(vocab)
    assert m.type == pieces.UNIGRAM
    for n in (0, 1, 7, 400):
        text = "".join(rng.choices("abcd", k=n))
        best = [(0.0, 0)] + [None] * n
        for i in range(1, n + 1):
            for k in range(min(m.max_piece, i), 0, -1):
                p = text[i - k : i]
                s = m.scores[m.ids[p]] if p in m.ids else m.least if k == 1 else None
                if s is not None and (best[i] is None or best[i - k][0] + s > best[i][0] + 1e-12):
                    best[i] = (best[i - k][0] + s, k)
        got = list(m.segments(text))
        assert "".join(got) == text
        assert sum(m.scores[m.ids[p]] if p in m.ids else m.least for p in got) == pytest.approx(best[n][0])


def test_zip_archives():
    for force in (False, True):
        out = io.BytesIO()
        z = warc.ZipWriter(out, force)
        z.add("a/b", [b"hello ", b"world"])
        z.add("empty", [])
        z.close()
        raw = out.getvalue()
        assert zipfile.ZipFile(io.BytesIO(raw)).read("a/b") == b"hello world"
        r = warc.ZipReader(lambda n, at: raw[at : at + n], len(raw))
        at, n = r.place("a/b")
        assert raw[at : at + n] == b"hello world" and r.place("empty")[1] == 0
    out = io.BytesIO()
    with zipfile.ZipFile(out, "w", zipfile.ZIP_DEFLATED) as z:
        z.writestr("x", "y" * 99)
    raw = out.getvalue()
    with pytest.raises(ValueError, match="compressed"):
        warc.ZipReader(lambda n, at: raw[at : at + n], len(raw)).place("x")
    with pytest.raises(ValueError, match="not a ZIP"):
        warc.ZipReader(lambda n, at: b"nothing here"[at : at + n], 12)


def test_archive_round_trip(spark):
    big, small = "é" * 700, "s" * 900
    data = [(1, "http://a/\r\nX: y", big), (2, None, big), (3, "u", small), (4, "u", small), (5, "u", None), (6, "u", ""), (None, "u", big), (8, "u", "z" * 300_000), (9, "u", big + "!")]
    pages = spark.createDataFrame([(*r, "x") for r in data], "page_id long, url string, html string, payload string")
    out = warc.archive_round_trip(pages)
    got = {r["page_id"]: r for r in out.collect()}
    assert len(got) == len(data)
    assert {k: (r["record_type"], r["refers_to"]) for k, r in got.items()} == {1: ("revisit", 2), 2: ("response", None), 3: ("response", None), 4: ("response", None), 5: ("response", None), 6: ("response", None), None: ("revisit", 2), 8: ("response", None), 9: ("response", None)}
    assert got[1]["payload_bytes"] == 1400 and got[1]["payload_digest"] == got[2]["payload_digest"] and got[8]["payload"] == b"z" * 300_000
    assert warc.archive_round_trip(pages.limit(0)).count() == 0


def test_shared_lines_is_a_longest_common_subsequence():
    rng = random.Random(2)

    def slow(a, b):
        t = [[0] * (len(b) + 1) for _ in range(len(a) + 1)]
        for i, x in enumerate(a):
            for j, y in enumerate(b):
                t[i + 1][j + 1] = t[i][j] + 1 if x == y else max(t[i][j + 1], t[i + 1][j])
        return t[-1][-1]

    for _ in range(200):
        a, b = ([rng.randrange(4) for _ in range(rng.randrange(12))] for _ in "ab")
        got = sorted(htmltext.shared_lines(a, b))
        it = iter(b)
        assert len(got) == slow(a, b) and all(a[i] in it for i in got)


def test_page_text():
    page = """<!DOCTYPE html><html><head><title>T</title><style>p{}</style><script>"<p>no</p>"</script></head><body><nav><ul><li><a href=/a>Menu</a></ul></nav>
    <div class="cookie-notice">We use cookies</div><!-- <p>gone</p> --><article><h1>Head &amp; line</h1><p>One <b>two</b>three<br>four &eacute;&#233;
    five<p>Six<div class="ad">Buy</div><section class="comments"><p>First!</p></section><form><input><button>Go</button></form><table><tr><td>a<td>b</table></article><aside>Side</aside><footer>&copy;</footer>"""
    assert htmltext.main_text(htmltext.blocks(page), None) == "Head & line\nOne twothree four éé five\nSix\na\nb"
    plain = "<body><div>Site name</div><p>Text 1</p><p>Text 2</p><div>Terms</div>"
    other = [htmltext.line_digest(t) for t in ("Site name", "Else", "Terms")]
    assert htmltext.main_text(htmltext.blocks(plain), other) == "Text 1\nText 2"
    assert htmltext.main_text(htmltext.blocks(None), other) == "" and htmltext.blocks("<p>a<script>x") == [(0, "a")]


def test_pages_pair_with_their_neighbours(spark):
    line = lambda *x: "".join(f"<div>{t}</div>" for t in x)
    data = [(1, "http://a/x/1", line("Top", "A1", "End")), (2, "http://a/x/2", line("Top", "A2", "End")), (3, "http://a/x/3", line("Top", "A3", "Fin")), (4, "http://b/", line("Top", "B", "End")), (5, None, None), (5, None, None)]
    pages = spark.createDataFrame([(*r, "x") for r in data], "page_id long, url string, html string, text string")
    got = sorted((r["page_id"], r["text"], r["n_chars"]) for r in htmltext.extract(pages).collect())
    assert got == [(1, "A1", 2), (2, "A2", 2), (3, "A3\nFin", 6), (4, "Top\nB\nEnd", 9), (5, "", 0), (5, "", 0)]
    assert htmltext.extract(pages.limit(0)).count() == 0


def test_held_out_accuracy(spark, sf):
    out = queries()["op9_language"](spark, sf)
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang")
    tested = out.join(docs, "doc_id").where("held_out AND lang IS NOT NULL")
    assert out.count() == docs.count()
    assert tested.where("lang = lang_pred").count() >= 0.95 * tested.count() > 0
    assert out.where("score < 0 OR score > 1").count() == 0


def test_language_cases(spark):
    train = spark.createDataFrame([(1, "the cat and the dog", "en"), (2, "le chat et le chien", "fr"), (3, "кошка и собака", "ru"), (4, None, "en"), (5, "mystery", None)], "doc_id long, text string, lang string")
    m = langid.fit(train)
    assert m.langs == ["en", "fr", "ru"]
    assert m.predict("the dog and the cat")[0] == "en" and m.predict("собака кошка")[0] == "ru" and m.predict("le chien")[0] == "fr"
    assert m.predict(None) == ("und", 0.0) and m.predict("12 34 !!") == ("und", 0.0)
    mixed = "the cat and the dog " * 8 + "le chat et le chien " * 4
    assert [x[2] for x in m.spans(mixed)] == ["en", "fr"] and m.predict(mixed)[0] == "en"
    assert langid.fit(train.limit(0)).predict("the")[0] == "und"
    docs = spark.createDataFrame([(None, "the", "x", 1), (1, "the cat " * 20_000, "x", 1)], "doc_id long, text string, lang_pred string, score int")
    assert sorted(r["lang_pred"] for r in langid.identify(docs, m).collect()) == ["en", "en"]


def slow_groups(texts, percent=85):
    sets = []
    for t in texts:
        w = [x for x in __import__("re").findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t or ""))]
        sets.append({tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    root = list(range(len(texts)))
    for i, a in enumerate(sets):
        for j, b in enumerate(sets[:i]):
            if a and b and 100 * len(a & b) >= percent * len(a | b):
                x, y = root[i], root[j]
                root = [min(x, y) if r in (x, y) else r for r in root]
    return [len(s) for s in sets], root


def edited(rng, words, n):
    words = list(words)
    for i in rng.sample(range(len(words)), n):
        words[i] = f"w{rng.randrange(10**9)}"
    return " ".join(words)


def test_groups_equal_brute_force(spark):
    rng = random.Random(5)
    texts: list = [None, "", "  ", "one", "One", "a b c d", "a b c d e f"]
    for _ in range(6):
        base = [f"v{rng.randrange(10**9)}" for _ in range(rng.choice((30, 120, 400)))]
        texts += [" ".join(base), " ".join(base).upper()] + [edited(rng, base, rng.randint(0, max(1, len(base) // 50))) for _ in range(12)]
    sizes, root = slow_groups(texts)
    df = spark.createDataFrame([(i, t, "c", "k") for i, t in enumerate(texts)], "doc_id long, text string, cls string, key string")
    for block in (256, 4):
        got = neardup.near_duplicates(df, block=block).orderBy("doc_id").collect()
        assert [r["n_shingles"] for r in got] == sizes and [r["component_id"] for r in got] == root
        assert all(r["kept"] == (r["doc_id"] == r["component_id"]) for r in got)
    kept = neardup.deduplicate(df)
    assert kept.columns == df.columns and sorted(r["doc_id"] for r in kept.collect()) == sorted(set(root))
    assert neardup.near_duplicates(df.limit(0)).count() == 0
    again = spark.createDataFrame([(None, "x y"), (3, "x y"), (3, "x y"), (3, "other"), (None, None)], "doc_id long, text string")
    assert sorted((r["doc_id"] or -1, r["component_id"] or -1) for r in neardup.near_duplicates(again).collect()) == [(-1, -1), (-1, 3), (3, 3), (3, 3), (3, 3)]


def test_pigeonhole_keys_meet_within_the_radius():
    import numpy as np

    rng = np.random.default_rng(0)
    for chunks, rows, radius in ((4, 3, 3), (4, 3, 5), (3, 4, 2), (5, 2, 7)):
        for _ in range(50):
            a = rng.integers(0, 1 << 15, chunks * rows, dtype=np.uint16)
            b = a.copy()
            for i in rng.choice(chunks * rows, min(radius, chunks * rows), replace=False):
                b[i] += np.uint16(1)
            keys = neardup.chunk_keys(np.array([a, b]), chunks, radius)
            assert set(keys[0]) & set(keys[1])


def test_shingle_blocks(monkeypatch):
    text = " ".join(f"Word{i % 97}é" for i in range(4000))
    whole = shingles.shingle_set(text)
    monkeypatch.setattr(shingles, "BLOCK", 1000)
    assert (shingles.shingle_set(text) == whole).all()
    assert (shingles.shingle_set(text.upper().replace("É", "é")) == whole).all() and len(shingles.shingle_set("a b")) == 1


def test_pipeline_equals_brute_force(spark, sf):
    import corpus_pipeline
    from tests_brute import contaminated

    got = {r["doc_id"]: list(r["ids"]) for r in corpus_pipeline.run(spark, sf).collect()}
    docs = [(r["doc_id"], r["text"]) for r in spark.read.parquet(f"{sf}/documents.parquet").orderBy("doc_id").collect()]
    docs = [d for d in docs if any(c.isalpha() for c in d[1] or "")]
    _, root = slow_groups([t for _, t in docs], corpus_pipeline.NEAR)
    docs = [d for i, d in enumerate(docs) if root[i] == i]
    bench = [r["text"] for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    lib = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))
    assert got == {i: lib.encode(t) for i, t in docs if not contaminated(t, bench)}
