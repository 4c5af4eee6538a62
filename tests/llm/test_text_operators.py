"""Decontamination, fingerprints, chats and URL filters against SQL and plain Python."""

import hashlib
import re

import pytest
import xxhash
from pyspark.sql import functions as F

from conftest import duck, rows
from tidemark.llm import chat, decontaminate, simhash, urlfilter
from tidemark.llm.queries import oracle_sql, queries

DOCS = "doc_id long, text string, lang string, source string, n_chars long, hit string, at int"


@pytest.mark.parametrize("name", sorted(oracle_sql()))
def test_equals_sql(spark, sf, name):
    assert rows(queries()[name](spark, sf)) == duck(oracle_sql()[name])


def docs(spark, texts, ids=None):
    return spark.createDataFrame([(i if ids is None else ids[i], t, None, None, None, "x", 1) for i, t in enumerate(texts)], DOCS)


def bench(spark, texts):
    return spark.createDataFrame([(i, t) for i, t in enumerate(texts)], "item_id long, text string")


def slow_hits(text, items, width=10):
    words = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    w, hit, found = words(text), set(), set()
    for i, t in items:
        b = words(t)
        for a in range(max(1, len(b) - width + 1)) if b else ():
            g = b[a : a + width]
            for p in range(len(w) - len(g) + 1):
                if w[p : p + len(g)] == g:
                    hit |= set(range(p, p + len(g)))
                    found.add(str(i))
    return len(w), len(hit), len(found), hashlib.sha256(",".join(sorted(found)).encode()).hexdigest()


TEXTS = ["One two, three! Four five six seven eight nine ten ELEVEN twelve", None, "", "...", "short item", "x short ITEM, short item y", "ten " * 30, "É é Ünï 中文 short", "pad " * 5000 + "a b c d e f g h i j k", "short item"]
ITEMS = ["one two three four five six seven eight nine ten eleven", "short item", None, "", "ten ten ten ten ten ten ten ten ten ten", "a b c d e f g h i j", "SHORT item"]


def test_contamination_cases(spark):
    got = {}
    for r in decontaminate.contamination(docs(spark, TEXTS), bench(spark, ITEMS)).collect():
        got[r["doc_id"]] = (r["n_words"], r["n_hit"], r["n_items"], r["items_sha256"])
        assert r["contaminated"] == (r["n_hit"] > 0)
    assert got == {i: slow_hits(t, list(enumerate(ITEMS))) for i, t in enumerate(TEXTS)}


def test_contamination_repeated_null_and_empty(spark):
    d = docs(spark, ["short item", "short item", "short item", "z"], [None, 7, 7, 7])
    r = decontaminate.contamination(d, bench(spark, ["short item"]))
    assert sorted(((x["doc_id"] or -1), x["n_hit"]) for x in r.collect()) == [(-1, 2), (7, 0), (7, 2), (7, 2)]
    assert decontaminate.contamination(d, bench(spark, [])).where("contaminated").count() == 0
    assert decontaminate.contamination(d.limit(0), bench(spark, ["short item"])).count() == 0
    assert [x["text"] for x in decontaminate.decontaminate(d, bench(spark, ["short item"])).collect()] == ["z"]
    spans = decontaminate.decontaminate(docs(spark, ["A b, short   item. End!", None, "short item"]), bench(spark, ["short item"]), "spans")
    assert spans.columns == docs(spark, []).columns
    assert [x["text"] for x in spans.orderBy("doc_id").collect()] == ["A b. End!", None, ""]


def slow_simhash(text):
    w = [re.sub("[A-Z]", lambda m: m[0].lower(), x) for x in re.findall(r"[^\x20\x09-\x0D]+", text)]
    votes = [0] * 128
    for i in range(max(1, len(w) - 4) if w else 0):
        h = 42
        for x in w[i : i + 5]:
            h = xxhash.xxh64_intdigest(x.encode(), seed=h)
        g = xxhash.xxh64_intdigest(h.to_bytes(8, "little"), seed=42)
        for b in range(64):
            votes[b] += 1 if h >> b & 1 else -1
            votes[64 + b] += 1 if g >> b & 1 else -1
    half = lambda v: sum(1 << b for b in range(64) if v[b] > 0)
    return f"{half(votes[:64]):016x}{half(votes[64:]):016x}"


def alike(a, b):
    return 1 - (int(a, 16) ^ int(b, 16)).bit_count() / 128


def slow_fingerprints(pairs):
    """(doc_id, text) in order."""
    out = []
    for n, (i, t) in enumerate(pairs):
        t, nxt = t or "", pairs[(n + 1) % len(pairs)][1] or ""
        k = len(t) // 2
        e = t[: len(t) - k] + nxt[:k]
        a, b, c = slow_simhash(t), slow_simhash(e), slow_simhash(nxt)
        out.append((i, len(t), hashlib.sha256(e.encode()).hexdigest(), a, b, alike(a, b), alike(a, c)))
    return out


def test_fingerprints_equal_brute_force(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    want = slow_fingerprints([(r["doc_id"], r["text"]) for r in d.orderBy("doc_id").collect()])
    assert sorted(map(tuple, simhash.fingerprints(d.repartition(3)).collect())) == want


def test_fingerprint_cases(spark):
    texts = [None, "", "a", "𝒳 é 中文 word " * 9, "one two three", " \n\t ", "pad " * 20000]
    d = docs(spark, texts)
    assert sorted(map(tuple, simhash.fingerprints(d).collect())) == slow_fingerprints(list(enumerate(texts)))
    one = simhash.fingerprints(docs(spark, ["only this text here now"])).first()
    assert one["near_next"] == 1 and one["near_edited"] <= 1
    assert simhash.fingerprints(d.limit(0)).count() == 0
    twice = simhash.fingerprints(docs(spark, ["q w e r t y", "q w e r t y", "z x c v b"], [None, 4, 4]))
    assert twice.count() == 3 and len({r["fingerprint"] for r in twice.collect()}) == 2


def test_neighbours_within_the_radius_equal_brute_force(spark, sf):
    d = spark.read.parquet(f"{sf}/documents.parquet")
    got = simhash.searched(d, radius=6, every=7).collect()
    prints = {r["doc_id"]: int(r["fingerprint"], 16) for r in got}
    assert len(got) == d.count() == len(prints)
    for r in got:
        near = sum((prints[r["doc_id"]] ^ v).bit_count() <= 6 for v in prints.values()) - 1
        assert r["n_within"] == (near if r["doc_id"] % 7 == 0 else None)
    assert sum(r["n_within"] or 0 for r in got) > 0


def test_search_cases(spark):
    texts = ["a b c d e f"] * 4 + [None, "", "x y z"]
    got = simhash.searched(docs(spark, texts, [50, 50, 1, None, 100, 2, 150])).collect()
    assert sorted((r["doc_id"] is None, r["doc_id"], r["n_within"]) for r in got if r["doc_id"] is not None) == [
        (False, 1, None), (False, 2, None), (False, 50, 3), (False, 50, 3), (False, 100, 1), (False, 150, 0),
    ]
    assert [r["n_within"] for r in got if r["doc_id"] is None] == [None]
    assert simhash.searched(docs(spark, texts).limit(0)).count() == 0


def test_hamming_search_is_exhaustive(spark):
    import random

    rng = random.Random(1)
    base = [rng.getrandbits(128) for _ in range(40)]
    for b in base[:20]:
        v = b
        for bit in rng.sample(range(128), rng.randint(0, 6)):
            v ^= 1 << bit
        base.append(v)
    signed = lambda x: x - (1 << 64) if x >> 63 else x
    f = spark.createDataFrame([(i, signed(v >> 64), signed(v & (1 << 64) - 1)) for i, v in enumerate(base)] + [(99, None, None)], "id long, hi long, lo long")
    for radius in (0, 2, 4):
        want = {(i, j, (a ^ b).bit_count()) for i, a in enumerate(base) for j, b in enumerate(base) if (a ^ b).bit_count() <= radius}
        assert {tuple(r) for r in simhash.hamming_search(f, f, radius).collect()} == want


def test_chats(spark):
    schema = "conv_id long, turn long, role string, text string, chain string"
    turns = {1: ["hi"], 2: ["hi", "yo"], 3: ["hi", "yo", "bye"], 4: ["hi", "no"], 5: ["hi", "yo", "bye"], 6: [None], 7: [""]}
    log = spark.createDataFrame([(c, i, "user" if i % 2 == 0 else "bot", t, "x") for c, ts in turns.items() for i, t in enumerate(ts)], schema)
    got = {r["conv_id"]: r["text"] for r in chat.format_chats(log).collect()}
    assert set(got) == {3, 4, 6, 7}
    assert got[4] == "<|im_start|>user\nhi<|im_end|>\n<|im_start|>bot\nno<|im_end|>\n"
    assert chat.format_chats(log.limit(0)).count() == 0
    odd = spark.createDataFrame([(None, None, None, None, "x"), (9, 1, "u", "a" * 200_000, "x"), (9, 1, "u", "a" * 200_000, "x")], schema)
    assert {(r["conv_id"], r["n_turns"]) for r in chat.format_chats(odd).collect()} == {(None, 1), (9, 2)}


def slow_verdict(url):
    host, path = urlfilter.split_url(url)
    best = None
    for v, h, p in urlfilter.RULES:
        if (host == h or host.endswith("." + h)) and path.startswith(p) and (best is None or len(h + p) > len(best[0])):
            best = (h + p, v)
    if best:
        return host, path, best[0], best[1]
    return host, path, None, "block" if set(re.findall(r"[^.\-_:]+", host)) & set(urlfilter.TERMS) else "allow"


URLS = [None, "", "no scheme", "http://", "https://Example.ORG/es/x?y#z", "http://a.example.org/en/12", "http://example.org/en/2", "http://xexample.org/es/", "http://b.com/fr/1", "http://b.com/de/", "http://com/de/", "http://my-casino.net/", "ftp://h?q", "http://x.org#f", "a://b://c/d"]


def test_urls(spark):
    pages = spark.createDataFrame([(i, u, "x", "y") for i, u in enumerate(URLS)] + [(None, URLS[4], "x", "y")], "page_id long, url string, html string, host string")
    got = sorted(map(tuple, urlfilter.filter_urls(pages).collect()), key=repr)
    assert got == sorted([(i, *slow_verdict(u)) for i, u in enumerate(URLS)] + [(None, *slow_verdict(URLS[4]))], key=repr)
    assert urlfilter.filter_urls(pages.limit(0)).count() == 0


def test_digest_collisions_are_confirmed(monkeypatch):
    monkeypatch.setattr(urlfilter.xxhash, "xxh64_intdigest", lambda s: len(s))
    f = urlfilter.DigestFilter(urlfilter.pack([("block", "ab.cd", "/"), ("allow", "ef.gh", "/")], []))
    assert f.probe(["ef.gh/", "ab.cd/", "zz.zz/", "q"]) == ["allow", "block", None, None]
    assert F is not None
