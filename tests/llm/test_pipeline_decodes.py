"""The pipeline's last stage decodes what it encoded and marks what doesn't come back."""

import hashlib

from tidemark.llm import pieces

COLUMNS = "doc_id long, text string, lang string, source string, n_chars long"


def test_pieces_stage_checks_by_decoding(spark, sf, monkeypatch):
    import corpus_pipeline

    texts = ["plain text", "日本語🙂", "a ▁b", "", None]
    docs = spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in enumerate(texts)], COLUMNS)
    got = {r["doc_id"]: r for r in corpus_pipeline.pieces(spark, docs, sf).collect()}
    assert len(got) == len(texts) and all(r["round_trip"] for r in got.values())
    want = [hashlib.sha256((t or "").replace("▁", " ").encode()).hexdigest() for t in texts]
    assert [got[i]["decoded_sha256"] for i in range(len(texts))] == want


def test_a_text_that_does_not_come_back_is_marked(spark, monkeypatch):
    from tidemark import _tokenizer_assets

    docs = spark.createDataFrame([(1, "one two"), (2, "three")], "doc_id long, text string")

    class Lossy:
        def __init__(self, path):
            self.own = pieces.load(path)

        def encode(self, text):
            return self.own.encode(text)[:1] if text == "three" and len(self.own.encode(text)) > 1 else self.own.encode(text + "!" if text == "three" else text)

        def decode(self, ids):
            return self.own.decode(ids)

    # run the batch function itself, so that the stand-in is used
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    held = {}
    monkeypatch.setattr(type(docs), "mapInArrow", lambda self, f, schema: held.update(f=f, schema=schema) or self)
    pieces.encode(docs, path, check=True)
    lossy = Lossy(path)
    monkeypatch.setattr(pieces, "load", lambda p: lossy)
    import pyarrow as pa

    out = list(held["f"](iter([pa.RecordBatch.from_pydict({"doc_id": [1, 2], "text": ["one two", "three"]})])))[0]
    assert out.column("round_trip").to_pylist() == [True, False]
