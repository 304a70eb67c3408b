"""The pipeline's language stage goes by what the machines predict."""

from peerjoin.llm import language_id

SAYS = {"en": "the cat sat on the mat and the dog was with them", "de": "der hund und die katze sind nicht auf der matte"}


def corpus(spark):
    rows = [(i, SAYS[lang] + f" {i}", lang) for i in range(40) for lang in (("en", "de")[i % 2],)]
    rows += [(100, "the dog and the cat", None), (101, "die katze und der hund", None), (102, "123 456", None), (103, None, "en")]
    return spark.createDataFrame(rows, "doc_id long, text string, lang string")


def test_null_languages_take_the_prediction_and_und_goes(spark):
    docs = corpus(spark)
    kept = {r["doc_id"]: r["lang"] for r in language_id.keep_identified(docs).collect()}
    told = {r["doc_id"]: r["lang_pred"] for r in language_id.identify(docs).collect()}
    assert set(kept) == {i for i, lang in told.items() if lang != "und"} == {*range(40), 100, 101}
    assert (kept[100], kept[101]) == (told[100], told[101]) == ("en", "de")


def test_a_verdict_of_the_machines_rejects_a_lettered_text(spark, monkeypatch):
    machines = language_id.Machines(["de", "und"])
    monkeypatch.setattr(language_id, "learn", lambda docs, **how: machines)
    machines.weights[:] = -1  # every vote goes to the second language
    assert language_id.keep_identified(corpus(spark)).count() == 0
