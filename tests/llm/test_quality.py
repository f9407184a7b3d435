import numpy as np
from progagg.llm import quality as ql
from pyspark.sql import functions as F


def test_held_out_accuracy_and_pipeline_stage(spark, sf):
    sf = sf.replace("0.001", "0.01")
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    known = F.pmod(F.col("doc_id"), F.lit(3)) > 0
    model = ql.train(docs, labels.where(known))
    rows = ql.score_documents(docs, model).join(labels.where(~known), "doc_id").collect()
    assert len(rows) > 80
    assert np.mean([r.keep == (r.quality == 1) for r in rows]) >= 0.95
    assert np.mean([r.keep for r in rows if r.quality == 1]) >= 0.97
    assert all(t > 0 and m > 0 for t, m in model.taught)  # each view teaches the other
    alone = ql.train(docs, labels.where(known), rounds=0)
    without = ql.score_documents(docs, alone).join(labels.where(~known), "doc_id").collect()
    assert np.mean([r.keep == (r.quality == 1) for r in rows]) >= np.mean([r.keep == (r.quality == 1) for r in without])


def test_odd_documents(spark, odd_docs, no_docs):
    none = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    kept = ql.keep_good(odd_docs, none)
    assert kept.columns == odd_docs.columns and kept.count() == 11  # nothing is learned, everything stays
    some = spark.createDataFrame([(3, 1, 0), (3, 0, 0), (7, 0, 0), (2, None, 0), (99, 1, 1)], "doc_id long, quality int, toxic int")
    model = ql.train(odd_docs, some)
    rows = ql.score_documents(odd_docs, model).collect()
    assert len(rows) == 11 and all(0 <= r.p_good <= 1 for r in rows)
    assert ql.keep_good(no_docs, some).count() == 0


def test_sums_do_not_depend_on_partitions(spark, sf):
    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    a, b = (ql.train(docs.repartition(n), labels, rounds=1) for n in (1, 5))
    assert np.allclose(a.text.weights, b.text.weights, atol=1e-6)


def dense_reference(docs, labels):
    """The co-training in plain NumPy on whole matrices; only features and folds come from the library."""
    rows = ql._features(docs).join(labels.where("quality is not null").groupBy("doc_id").agg((F.avg("quality") >= 0.5).cast("double").alias("y")), "doc_id", "left")
    rows = rows.withColumn("fold", F.pmod(F.xxhash64("doc_id", F.lit("fold")), F.lit(ql.FOLDS))).toPandas()
    y, held = rows.y.to_numpy(float), (rows.fold == 0).to_numpy()
    views = []
    for col in ("xt", "xm"):
        x = np.stack([np.frombuffer(v, np.float32) for v in rows[col]]).astype(float)
        std = x.std(0)
        scaled = (x - x.mean(0)) / np.where(std > 1e-6, std, 1)
        scaled[:, 0] = 1
        views.append(scaled)
    known = ~np.isnan(y)
    sigmoid = lambda z: 1 / (1 + np.exp(-np.clip(z, -30, 30)))

    def steps(x, target, weight, start, toward, ridge):
        w = start.copy()
        for _ in range(ql.STEPS):
            p = sigmoid(x @ w)
            g, h = x.T @ (weight * (target - p)), (x.T * (weight * p * (1 - p) + 1e-9)) @ x
            move = np.linalg.solve(h + ridge * np.eye(len(w)), g - ridge * (w - toward))
            w = w + move / max(1.0, np.abs(move).max() / 4)
        return w

    fit, own = known & ~held, known & held
    weights = [steps(x[fit], y[fit], np.ones(fit.sum()), np.zeros(x.shape[1]), 0, ql.RIDGE) for x in views]

    def calibrated():
        out = []
        for x, w in zip(views, weights):
            z = np.stack([np.clip(x[own] @ w, -8, 8), np.ones(own.sum())], 1)
            line = steps(z, y[own], np.ones(own.sum()), np.array([1.0, 0.0]), np.array([1.0, 0.0]), ql.LINE_RIDGE)
            out.append(max(line[0], 0) * (x @ w) + line[1])
        return out

    rate = (y[own].sum() + 1) / (own.sum() + 2)
    for _ in range(ql.ROUNDS):
        scores = calibrated()
        told = []
        for z in scores:
            counts = np.bincount(ql._bin(z[~known]), minlength=ql.SCORE_BINS)
            edge = np.linspace(-ql.SCORE_RANGE, ql.SCORE_RANGE, ql.SCORE_BINS + 1)
            total, share = counts.sum(), ql.CONFIDENT
            low = next(k for k in range(ql.SCORE_BINS) if counts[: k + 1].sum() >= share * total)
            high = next((k for k in range(ql.SCORE_BINS) if counts[: k + 1].sum() > (1 - share) * total), ql.SCORE_BINS - 1)
            p = sigmoid(z)
            told.append((p, np.where((z <= edge[low + 1]) | (z >= edge[high]), ql.PSEUDO_WEIGHT * np.abs(p - rate) / max(rate, 1 - rate), 0)))
        for k, (target, weight) in enumerate(reversed(told)):  # each learns from the other
            use = fit | ~known
            weights[k] = steps(views[k][use], np.where(known, y, target)[use], np.where(known, 1, weight)[use], weights[k], 0, ql.RIDGE)
    t, m = calibrated()
    return dict(zip(rows.doc_id, sigmoid(t + m - np.log(rate / (1 - rate)))))


def test_query_equals_a_dense_reference(spark, sf):
    from progagg.llm.queries import queries

    docs, labels = (spark.read.parquet(f"{sf}/{t}.parquet") for t in ("documents", "labels"))
    want = dense_reference(docs, labels)
    rows = queries()["op4_cotrained_quality"](spark, sf).collect()
    assert len(rows) == len(want) and all(abs(r.p_good - want[r.doc_id]) < 1e-5 for r in rows)
    assert all(r.keep == (want[r.doc_id] >= 0.5) for r in rows)


def test_a_task_of_keep_good_gives_its_free_memory_back(odd_docs, monkeypatch):
    import pyarrow as pa

    class Docs:  # hands over what a task runs
        columns, schema = odd_docs.columns, odd_docs.schema
        mapInArrow = lambda self, run, schema: run

    calls = []
    monkeypatch.setattr(ql, "give_back", lambda: calls.append(1))
    monkeypatch.setattr(ql, "train", lambda docs, labels: ql.QualityModel(*[ql.View(np.zeros(w), np.ones(w), np.zeros(w)) for w in (ql.TEXT_WIDTH, ql.META_WIDTH)], 0.0, False))
    batch = pa.RecordBatch.from_pylist([r.asDict() for r in odd_docs.collect()])
    out = ql.keep_good(Docs(), None)(iter([batch, batch]))
    assert sum(b.num_rows for b in out) == 22 and calls == [1]
