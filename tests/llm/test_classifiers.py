import zlib

import numpy as np
import pytest

from pairjoin.llm import quality, toxicity

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def tables(spark):
    return [spark.read.parquet(f"{SF}/{t}.parquet") for t in ("documents", "labels")]


def accuracy(got, labels, column):
    truth = {r["doc_id"]: r[column] for r in labels.collect()}
    held = [r for r in got if r["held_out"] and r["doc_id"] in truth]
    return np.mean([r["predicted"] == truth[r["doc_id"]] for r in held])


def test_quality_on_held_out_rows(tables):
    docs, labels = tables
    got = quality.quality_scores(docs, labels).collect()
    assert len(got) == docs.count()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 3 == 1) and r["predicted"] == (r["score"] >= 0.5) for r in got)
    assert accuracy(got, labels, "quality") > 0.97


def test_toxicity_on_held_out_rows(tables):
    docs, labels = tables
    got = toxicity.toxicity_scores(docs, labels).collect()
    assert all(r["held_out"] == (zlib.crc32(str(r["doc_id"]).encode()) % 5 == 0) and 0 <= r["score"] <= 1 for r in got)
    assert accuracy(got, labels, "toxic") > 0.93


def test_held_out_labels_are_not_read(tables):
    from pyspark.sql import functions as F

    docs, labels = tables
    turned = labels.withColumn("quality", F.when(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, 1 - F.col("quality")).otherwise(F.col("quality")))
    one, two = ({r["doc_id"]: r["score"] for r in quality.quality_scores(docs, x).collect()} for x in (labels, turned))
    assert one == pytest.approx(two)


@pytest.mark.parametrize("score", [quality.quality_scores, toxicity.toxicity_scores])
def test_odd_rows_and_missing_classes(spark, make_docs, score):
    docs = make_docs([(1, None), (2, ""), (3, " \n"), (4, "!!!"), (5, "word " * 20_000), (None, "x y"), (6, "a"), (6, "a")])
    one = spark.createDataFrame([(6, 1, 1), (5, None, None), (999, 0, 0)], "doc_id long, quality int, toxic int")
    got = score(docs, one).collect()
    assert len(got) == 8 and all(0 <= r["score"] <= 1 for r in got)
    assert score(docs.limit(0), one).count() == 0


def test_rejected_documents_go_with_columns_kept(tables):
    docs, labels = tables
    kept = quality.good_documents(docs, labels)
    bad = {r["doc_id"] for r in quality.quality_scores(docs, labels).filter("predicted = 0").collect()}
    assert kept.columns == docs.columns
    assert {r["doc_id"] for r in kept.select("doc_id").collect()} == {r["doc_id"] for r in docs.select("doc_id").collect()} - bad


def test_cholesky_score_is_the_density_ratio():
    rng = np.random.default_rng(0)
    n = quality.N
    model = quality.Discriminant(np.zeros((2, n)), np.stack([np.eye(n), 2 * np.eye(n)]), np.array([0.0, n * np.log(2)]), np.zeros(n), np.ones(n))
    x = rng.standard_normal((5, n))
    logs = [-0.5 * (x**2).sum(1), n * np.log(2) - 0.5 * (4 * x**2).sum(1)]
    assert np.allclose(model.log_odds(x), logs[1] - logs[0])


def test_fit_is_the_dense_computation(spark):
    """Sums over partitions against numpy on the whole matrix."""
    rng = np.random.default_rng(4)
    n = quality.N
    x = rng.standard_normal((400, n)) * rng.uniform(0.5, 3, n) + rng.uniform(-2, 2, n)
    y = (rng.random(400) < 0.3).astype(int)
    x[y == 1] += 0.7
    rows = spark.createDataFrame([(r.tolist(), int(k)) for r, k in zip(x, y, strict=True)], "stats array<double>, label int").repartition(5)
    model = quality.fit(rows)
    centre, scale = x.mean(0), x.std(0)
    z = (x - centre) / scale
    pooled = sum((z[y == c] - z[y == c].mean(0)).T @ (z[y == c] - z[y == c].mean(0)) for c in (0, 1)) / len(z)
    logs = []
    for c in (0, 1):
        own = z[y == c]
        toward = max(quality.TOWARDS_POOLED, n / (n + len(own)))
        cov = (1 - toward) * np.cov(own.T, bias=True) + toward * pooled
        cov = (1 - quality.TOWARDS_ROUND) * cov + quality.TOWARDS_ROUND * np.trace(cov) / n * np.eye(n)
        away = z - own.mean(0)
        logs.append(np.log(len(own) / len(z)) - 0.5 * np.linalg.slogdet(cov)[1] - 0.5 * np.einsum("ij,jk,ik->i", away, np.linalg.inv(cov), away))
    assert np.allclose(model.log_odds(x), logs[1] - logs[0], rtol=1e-6, atol=1e-6)
    assert quality.fit(rows.filter("label = 1")) is None


def test_gradient_is_that_of_the_loss():
    """Central differences of the weighted cross-entropy, in double precision."""
    rng = np.random.default_rng(9)
    net = toxicity.ConvNet.fresh(seed=1)
    net.tables, net.filters = net.tables.astype(float) * 3, [f.astype(float) for f in net.filters]
    net.bias, net.out, net.out_bias = rng.normal(0, 0.1, toxicity.UNITS), net.out.astype(float), 0.2
    sizes = [7, 1, 0, 12]
    first = np.concatenate([[0], np.cumsum(sizes)])
    ids = rng.integers(0, toxicity.BUCKETS, (20, toxicity.TABLES)).astype(np.int32)
    labels, weight = np.array([1, 0, 1, 0]), np.array([0.5, 1.0, 0.7, 0.3])

    def loss():
        left = toxicity.words_left(first)
        total = 0.0
        for r in range(4):
            pooled = np.zeros(toxicity.UNITS)
            if sizes[r]:
                own = slice(first[r], first[r + 1])
                acts = net.activations(ids[own], left[own])[1].astype(float)
                pooled = np.maximum(acts.max(0) + net.bias, 0)
            z = pooled @ net.out + net.out_bias
            total += weight[r] * (np.log1p(np.exp(-z)) if labels[r] else np.log1p(np.exp(z)))
        return total

    g = toxicity.gradients(net, ids, first, labels, weight)
    table = np.zeros_like(net.tables[1])
    np.add.at(table, ids[g.words, 1], g.rows)
    checks = [(net.bias, g.bias), (net.out, g.out), *zip(net.filters, g.filters, strict=True), (net.tables[1], table)]
    for value, slope in checks:
        flat, want = value.reshape(-1), slope.reshape(-1)
        where = np.argsort(-np.abs(want))[:6]
        for i in where:
            old, step = flat[i], 1e-2
            flat[i] = old + step
            up = loss()
            flat[i] = old - step
            down = loss()
            flat[i] = old
            assert abs((up - down) / (2 * step) - want[i]) <= 0.03 * abs(want).max() + 1e-4


def test_labels_that_disagree_and_a_bounded_sample(spark, make_docs, monkeypatch):
    rng = np.random.default_rng(1)
    rows = [(i, " ".join(f"w{rng.integers(50)}" for _ in range(40)) + (" awful" if i % 2 else "")) for i in range(120)]
    docs = make_docs(rows + rows[:5])
    labels = spark.createDataFrame([(i, i % 2) for i in range(120)] + [(i, 0) for i in range(120)], "doc_id long, toxic int")
    one, two = ([(r["doc_id"], r["score"]) for r in toxicity.toxicity_scores(docs, x, positives=30, negatives=30).orderBy("doc_id").collect()] for x in (labels, labels.repartition(9)))
    assert one == two and np.mean([(s >= 0.5) == (i % 2) for i, s in one]) > 0.9
    monkeypatch.setattr(toxicity, "SAMPLE_BYTES", 10 * 40 * 2 * toxicity.TABLES)
    source = docs.selectExpr("doc_id as id", "text")
    assert 2 <= toxicity._sample(source, labels.selectExpr("doc_id as id", "toxic as label").groupBy("id").agg({"label": "max"}).toDF("id", "label"), 30, 30).num_rows <= 10


def test_network_learns_a_word():
    rng = np.random.default_rng(2)
    ids = [rng.integers(0, toxicity.BUCKETS, (30, toxicity.TABLES)).astype(np.uint16) for _ in range(300)]
    labels = np.arange(300) % 2
    for i in np.flatnonzero(labels):
        ids[i][rng.integers(0, 30)] = 7
    net = toxicity.train(ids, labels, epochs=6)
    z = np.concatenate([net.logits(x.astype(np.int32), np.array([0, 30])) for x in ids])
    assert ((z > toxicity.best_threshold(z, labels, np.ones(300))) == labels).mean() > 0.98


def test_all_labelled_rows_are_learnt_from(spark, make_docs, monkeypatch):
    """A word that only texts beyond the first lot tell the class by."""
    rng = np.random.default_rng(8)
    rows = [(i, " ".join(f"w{'abcdefghij'[rng.integers(10)]}{'klmnopqrst'[rng.integers(10)]}" for _ in range(30))) for i in range(1500)]
    labels = spark.createDataFrame([(i, i % 2) for i in range(1500)], "doc_id long, toxic int")
    first = {r["id"] for c in (0, 1) for r in labels.selectExpr("doc_id as id", "toxic").filter(f"toxic = {c} and crc32(cast(id as string)) % 5 <> 0").orderBy(toxicity.F.xxhash64("id", toxicity.F.lit(11)), "id").limit(40).collect()}
    docs = make_docs([(i, t + ("" if i % 2 == 0 else " awful" if i in first else " dreadful")) for i, t in rows])
    monkeypatch.setattr(toxicity, "REPLICA_ROWS", 500, raising=False)
    got = [r for r in toxicity.toxicity_scores(docs, labels, positives=40, negatives=40).collect() if r["held_out"]]
    assert len(got) > 200 and np.mean([r["predicted"] == r["doc_id"] % 2 for r in got]) > 0.9
    again = toxicity.toxicity_scores(docs.repartition(7), labels.repartition(3), positives=40, negatives=40).collect()
    after = {r["doc_id"]: r["score"] for r in again}
    assert max(abs(r["score"] - after[r["doc_id"]]) for r in got) < 1e-3
