import zlib

from coaccess.llm import langid

WORDS = {
    "en": "the house and the river with that which should have been there",
    "de": "das haus und der fluss mit dem welches nicht schön gewesen wäre",
    "fr": "la maison et la rivière avec laquelle nous étions très heureux",
    "es": "la casa y el río con el cual estábamos muy contentos señor",
}


def rows():
    out = []
    for i in range(240):
        lang = sorted(WORDS)[i % 4]
        words = WORDS[lang].split()
        out.append((i, " ".join(words[(i + k) % len(words)] for k in range(5 + i % 7)), lang, None))
    return out + [(900, None, "en", None), (901, "", "de", None), (902, "12 34 !!", None, None), (903, "the river " * 20_000, None, None), (904, "the river and the house", None, None), (904, "the river and the house", None, None)]


def test_held_out_accuracy_and_odd_rows(spark):
    df = spark.createDataFrame(rows(), "doc_id long, text string, lang string, SCORE string").repartition(3)
    model = langid.fit(df.where(~langid.held_out()))
    assert set(model.languages) == {"germanic", "romance"}
    got = langid.identify(df, model).withColumn("held_out", langid.held_out()).collect()
    truth = {r[0]: r[2] for r in rows()}
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) for r in got)
    tried = [r for r in got if r["held_out"] and r["doc_id"] < 900]
    assert sum(r["lang_pred"] == truth[r["doc_id"]] for r in tried) / len(tried) > 0.95
    by_id = {r["doc_id"]: r for r in got}
    assert [by_id[i]["lang_pred"] for i in (900, 901, 902)] == ["und"] * 3 and by_id[903]["lang_pred"] == "en"
    assert all(0 <= r["score"] <= 1 for r in got) and len(got) == len(rows())


def test_without_labels_everything_is_unknown(spark):
    df = spark.createDataFrame([(1, "some words", None)], "doc_id long, text string, lang string")
    assert langid.identify(df, langid.fit(df)).first()["lang_pred"] == "und"
    assert langid.identify(df.limit(0), langid.fit(df)).count() == 0
