from timelink.llm.language_id import ParseSpec, references


def test_a_language_of_long_texts_only_has_a_reference(spark):
    long = "the words of a very long text " * 4000
    got = references(spark.createDataFrame([(long, "en"), ("ein kurzer Text", "de")], "text string, lang string"), ParseSpec())
    assert got["de"].strip() == "ein kurzer Text" and len(got["en"]) > 10_000 and got["en"].strip() in long
