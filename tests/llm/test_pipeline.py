"""The pipeline's stages on a small corpus with planted rows, against what each must decide."""

import corpus_pipeline
import pytest
from blockfold.llm import packing
from blockfold.llm.common import materialise

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def planted(spark, tmp_path_factory):
    where = str(tmp_path_factory.mktemp("corpus"))
    for t in ("labels", "benchmark"):
        spark.read.parquet(f"{SF}/{t}.parquet").write.parquet(f"{where}/{t}.parquet")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    item = spark.read.parquet(f"{SF}/benchmark.parquet").orderBy("item_id").first().text
    base = docs.orderBy("doc_id").where("lang = 'en' and n_chars between 1500 and 3000").first()
    more = [(10**6, base.text + " more", "en", "s", 1), (10**6 + 1, item, "en", "s", 1), (10**6 + 2, "12345 !!", "en", "s", 1), (10**6 + 3, None, None, "s", 0)]
    docs.unionByName(spark.createDataFrame(more, docs.schema)).write.parquet(f"{where}/documents.parquet")
    return where, base.doc_id


def test_stages(spark, planted):
    where, base = planted
    docs = spark.read.parquet(f"{where}/documents.parquet")
    columns, ids = docs.columns, [{r.doc_id for r in docs.select("doc_id").collect()}]
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = materialise(stage(spark, docs, where))
        assert docs.columns == columns, name
        ids.append({r.doc_id for r in docs.select("doc_id").collect()})
    assert all(b <= a for a, b in zip(ids, ids[1:], strict=False))
    assert {10**6 + 2, 10**6 + 3} <= ids[0] - ids[1] and len(ids[1]) > 0.97 * len(ids[0])
    if base in ids[2]:
        assert base in ids[3] and 10**6 not in ids[3]
    assert 10**6 + 1 not in ids[4]
    pieces = packing.pack(docs).groupBy("doc_id").agg({"length": "sum", "doc_tokens": "max"}).collect()
    assert {r.doc_id for r in pieces} == ids[4] and all(r["sum(length)"] == r["max(doc_tokens)"] for r in pieces)
    whole = {tuple(r) for r in corpus_pipeline.run(spark, where).select("doc_id", "doc_tokens").distinct().collect()}
    assert {i for i, _ in whole} == ids[4]
