import corpus_pipeline as cp
from progagg.llm import decontaminate, quality
from test_jaccard_join import brute_components


def test_run_against_brute_force(spark, sf):
    documents = spark.read.parquet(f"{sf}/documents.parquet")
    labels, items = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("labels", "benchmark"))
    model = quality.train(documents, labels)
    good = {r.doc_id for r in quality.score_documents(documents, model).where("keep").collect()}
    rows = [(r.doc_id, r.text) for r in documents.collect() if r.doc_id in good]
    first = {i for i, (_, c) in brute_components(rows).items() if i == c}
    clean = {r.doc_id for r in decontaminate.contamination(documents, items).where("not contaminated").collect()}
    got = cp.run(spark, sf)
    assert {r.doc_id for r in got.collect()} == first & clean
    assert got.columns == ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]


def test_stages_keep_columns(spark, sf, odd_docs):
    for name, stage in cp.STAGES[1:-1]:
        assert stage(spark, odd_docs, sf).columns == odd_docs.columns, name


def test_stages_bound_the_batches_of_python_workers(spark, sf, odd_docs, monkeypatch):
    from progagg.llm.common import BATCH_BYTES, BATCH_KEY

    for f in ("keep_good", "one_of_each", "remove_documents", "encode_documents"):
        monkeypatch.setattr(cp, f, lambda docs, *a: docs)
    before = spark.conf.get(BATCH_KEY)
    try:
        for name, stage in cp.STAGES:
            spark.conf.set(BATCH_KEY, "64m")
            stage(spark, odd_docs, sf)
            assert spark.conf.get(BATCH_KEY) == str(BATCH_BYTES), name  # the result is computed later
        spark.conf.set(BATCH_KEY, "64m")
        cp.run(spark, sf)
        assert spark.conf.get(BATCH_KEY) == "64m"
    finally:
        spark.conf.set(BATCH_KEY, before)
