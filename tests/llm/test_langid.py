import zlib

from quotapath.llm import langid


def test_held_out_accuracy(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    truth = {r.doc_id: r.lang for r in docs.select("doc_id", "lang").collect()}
    rows = langid.identify(docs).collect()
    assert len(rows) == len(truth)
    held = [r for r in rows if r.held_out]
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in rows)
    assert sum(r.lang_pred == truth[r.doc_id] for r in held) >= 0.99 * len(held) > 100
    assert all(0 <= r.score <= 1 for r in rows)


def test_held_out_languages_are_not_learned(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    other = docs.selectExpr("doc_id", "text", "CASE WHEN crc32(cast(cast(doc_id AS string) AS binary)) % 4 = 2 THEN 'xx' ELSE lang END AS lang")
    assert sorted(langid.identify(docs).collect()) == sorted(langid.identify(other).collect())


def test_backoff_order(spark):
    rows = [(i, t, g) for i, (t, g) in enumerate([("alpha beta alpha beta alphas", "a"), ("gamma delta gamma delta gammas", "b")] * 20)]
    model = langid.fit(spark.createDataFrame(rows, "doc_id long, text string, lang string"))
    lang, score = model.score(["alpha", "gammax", "deltoid", "", "123 !", None, "漢字", "BETA"])
    assert lang[:3] == ["a", "b", "b"] and lang[3:6] == ["und"] * 3 and lang[7] == "a"
    assert score[3] == score[5] == 0 and score[0] > 0.5 and abs(score[6] - 0.5) < 0.1


def test_edges(edges, no_docs):
    got = {r.doc_id: r for r in langid.identify(edges).collect()}
    assert got[0].lang_pred == got[1].lang_pred == got[2].lang_pred == "und"
    assert got[4].lang_pred in ("en", "de")
    assert langid.identify(edges).count() == edges.count()
    assert langid.identify(no_docs).collect() == []
    assert {r.lang_pred for r in langid.identify(edges.where("lang is null")).collect()} == {"und"}
