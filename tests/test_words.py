"""Words of documents are found row by row, without a shuffle of texts."""

import pyarrow as pa
import pyarrow.parquet as pq

from quotapath import workloads


def test_words_of_odd_texts(spark, tmp_path):
    texts = ["Alpha alpha ALPHAbeta abc abcd", None, "", "\u212Aelvin caf\u00e9s stra\u00dfe \u0130stanbul x1234word", "word\x00word", "Alpha gamma", "delta"]
    ids = [1, 2, 3, 4, 5, 1, None]
    pq.write_table(pa.table({"doc_id": pa.array(ids, pa.int64()), "text": pa.array(texts)}), tmp_path / "documents.parquet")
    words = workloads._words(spark, str(tmp_path))
    assert "Exchange" not in words._jdf.queryExecution().executedPlan().toString()
    want = [(1, "abcd"), (1, "alpha"), (1, "alpha"), (1, "alphabeta"), (1, "gamma"), (4, "elvin"), (4, "stra"), (4, "stanbul"), (4, "word"), (5, "word")]
    assert sorted(tuple(r) for r in words.collect()) == sorted(want)
    edges = workloads.graph(spark, str(tmp_path), "worddoc").undirected.select("src", "dst").collect()
    assert len(edges) == len({tuple(r) for r in edges}) == len(set(want))
