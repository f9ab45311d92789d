import hashlib

from quotapath import _tokenizer_assets
import pytest
import tiktoken

import corpus_pipeline
from quotapath.llm import bpe, decontaminate, toxicity
from quotapath.llm.common import stage_table

from .conftest import rows
from .test_lines import brute as brute_lines
from .test_simhash import brute_components, brute_fingerprint

SF = "/root/testdata/sf0.001"


def test_stages_are_those_asked_for():
    assert len(corpus_pipeline.STAGES) == 5 and corpus_pipeline.ORACLE_SQL is None


@pytest.mark.parametrize("sf", [SF])
def test_each_stage_on_its_input(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    columns = docs.columns
    benchmark = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    items = decontaminate.Items(benchmark, decontaminate.BUDGET)
    for name, stage in corpus_pipeline.STAGES:
        before = {r.doc_id: r for r in docs.collect()}
        docs = stage_table(stage(spark, docs, sf), name)
        after = {r.doc_id: r for r in docs.collect()}
        assert docs.count() == len(after)
        if name != "bpe":
            assert docs.columns == columns
            assert all(r.n_chars == len(r.text) and r.lang == before[i].lang for i, r in after.items())
        if name == "toxicity":
            labels = spark.read.parquet(f"{sf}/labels.parquet")
            bad = {r.doc_id for r in toxicity.toxicity(spark.createDataFrame(list(before.values())), labels).collect() if r.predicted}
            assert set(after) == set(before) - bad
        elif name == "line_dedup":
            assert sorted(((i, r.text) for i, r in after.items()), key=repr) == brute_lines([(i, r.text) for i, r in before.items()], 10)
        elif name == "simhash_near_dedup":
            comps = brute_components([(i, brute_fingerprint(r.text)) for i, r in sorted(before.items())])
            assert set(after) == {i for i, c in comps.items() if i == c}
        elif name == "decontamination":
            bad = {i for i, r in before.items() if items.found([decontaminate.normal(r.text)])}
            exact = {i for i, r in before.items() if any(t in r.text for _, t in benchmark)}
            assert exact <= bad and set(after) == set(before) - bad
        else:
            ranks = bpe.read_ranks(_tokenizer_assets.path("byte_bpe_50k.tiktoken"))
            own = tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})
            assert set(after) == set(before)
            for i, r in after.items():
                assert list(r.ids) == own.encode_ordinary(before[i].text) and r.n_tokens == len(r.ids)
                assert r.decoded_sha256 == hashlib.sha256(before[i].text.encode()).hexdigest()


def test_run_equals_the_stages(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for _, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF)
    assert rows(corpus_pipeline.run(spark, SF)) == rows(docs)


def test_edges(spark, edges, no_docs):
    for df in (edges, no_docs):
        docs = df
        for name, stage in corpus_pipeline.STAGES:
            docs = stage_table(stage(spark, docs, SF), name)
            if name != "bpe":
                assert docs.columns == df.columns
        if df is edges:
            got = rows(docs, "doc_id", "n_tokens")
            assert [i for i, _ in got] == [0, 3, 4, 6, 7] and got[0] == (0, 0)
        else:
            assert docs.collect() == []
