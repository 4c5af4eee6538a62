"""Every letter of a run counts, however long the run and whatever its scripts."""

from tidemark.llm import langid


def model(spark):
    train = [(1, "the cat and the dog went home", "en"), (2, "le chat et le chien sont partis", "fr"), (3, "кошка и собака ушли домой", "ru"), (4, "我们今天去北京看朋友", "zh")]
    return langid.fit(spark.createDataFrame(train, "doc_id long, text string, lang string"))


def test_pieces_are_the_whole_run():
    for word in ("a" * 39, "a" * 40, "a" * 41, "é" * 95, "abc北京кошка", "か\u0301漢ー字", "\u0301\u0301x", "日本語のテキスト", "Ꭰ" * 90 + "a"):
        got = langid.pieces(word)
        assert "".join(got) == word and max(map(len, got)) <= langid.PIECE
        assert all(len({s for s in map(langid._script, p) if s}) <= 1 for p in got)
    assert langid.pieces("abc北京кошка") == ("abc", "北京", "кошка") and langid.pieces("e\u0301té") == ("e\u0301té",)


def test_all_of_a_long_run_counts(spark):
    m = model(spark)
    run = "thecatandthedog" * 3 + "lechatetlechien" * 30
    assert m.predict(run)[0] == "fr"
    assert [x[2] for x in m.spans(run)][-1] == "fr" and m.spans(run)[0][0] == 0 and m.spans(run)[-1][1] == len(run)


def test_a_run_of_two_scripts_is_two_pieces(spark):
    m = model(spark)
    assert m.predict("ab" + "我们今天去北京看朋友" * 3)[0] == "zh"
    assert m.predict("the" + "кошкаисобака" * 3)[0] == "ru"


def test_fit_counts_the_pieces(spark):
    long = "".join(chr(0x61 + i % 26) for i in range(40)) + "qqqq"
    m = langid.fit(spark.createDataFrame([(1, long + " 北京abc", "x"), (2, "hello", "y")], "doc_id long, text string, lang string"))
    assert {"qqqq", long[:40], "北京", "abc"} <= set(m.words) and long not in m.words
