import re

import pytest

from crowdgraph.llm import bpe, decontaminate, secrets, simhash
from tests.llm.test_similar import linked

corpus_pipeline = pytest.importorskip("corpus_pipeline")
SF = "/root/testdata/sf0.001"


def test_stages_keep_what_plain_versions_keep(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    after = [docs]
    for name, stage in corpus_pipeline.STAGES:
        out = stage(spark, after[-1], SF)
        assert name == "bpe_encoding" or out.columns == docs.columns
        after.append(spark.createDataFrame(out.collect(), out.schema))
    rows = [{r.doc_id: r for r in d.collect()} for d in after]
    assert set(rows[1]) <= set(rows[0])
    _, want = linked([(i, r.text) for i, r in rows[1].items()])  # five words, similarity 0.8
    assert want <= set(rows[2]) and len(set(rows[2]) - want) <= 0.1 * (len(rows[1]) - len(want))
    auto = decontaminate.Automaton([(r.item_id, r.text.encode()) for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()])
    assert set(rows[3]) == {i for i, r in rows[2].items() if not auto.scan(decontaminate.normalised(r.text.encode()))[0].any()}
    assert set(rows[4]) == set(rows[3]) == set(rows[5])
    for i, r in rows[4].items():
        assert r.n_chars == len(r.text) and not re.search(secrets.RULES[1].pattern, r.text)
        assert r.text == rows[3][i].text or "[SECRET]" in r.text
    model = bpe.WordBpe(bpe.default_path())
    assert all(r.n_tokens == len(model.encode(r.text)) for r in rows[5].values())
    assert simhash.THRESHOLD == 3


def test_clean_documents_stay(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    toxic = {r.doc_id for r in spark.read.parquet(f"{SF}/labels.parquet").where("toxic = 1").collect()}
    kept = {r.doc_id for r in corpus_pipeline.drop_toxic(spark, docs, SF).collect()}
    clean = {r.doc_id for r in spark.read.parquet(f"{SF}/labels.parquet").where("toxic = 0").collect()}
    assert len(clean & kept) >= 0.9 * len(clean) and len(toxic - kept) >= 0.5 * len(toxic) > 0
