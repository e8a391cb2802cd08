"""Each stage of the pipeline against a brute-force version over what its predecessor wrote."""

import duckdb
import numpy as np
import pytest

import corpus_pipeline
from pairjoin.llm import decontamination, mixing, quality, training_order
from pairjoin.llm.folds import remainder

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def stages(spark, tmp_path_factory):
    """Rows before the first and after each stage, written and read again as ``run`` does."""
    root = tmp_path_factory.mktemp("stages")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    out = [docs]
    for name, stage in corpus_pipeline.STAGES:
        stage(spark, docs, SF).write.parquet(f"file://{root}/{name}")
        docs = spark.read.parquet(f"file://{root}/{name}")
        out.append(docs)
    return out, root


def ids(df):
    return {r["doc_id"] for r in df.select("doc_id").collect()}


def shingles(text):
    w = "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in text or "").replace("\t", " ").replace("\n", " ").replace("\r", " ").replace("\x0b", " ").replace("\x0c", " ").split(" ")
    w = [x for x in w if x]
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} - {()}


def test_quality_keeps_what_a_dense_model_accepts(spark, stages):
    """Means, covariances and densities by numpy over the whole labelled matrix."""
    out, _ = stages
    stats = {r["id"]: np.array(r["stats"]) for r in quality.document_statistics(out[0]).collect()}
    labels = spark.read.parquet(f"{SF}/labels.parquet").withColumn("fold", remainder(quality.F.col("doc_id"), 3)).filter("fold <> 1 and quality is not null").collect()
    known = [(r["doc_id"], r["quality"]) for r in labels if r["doc_id"] in stats]
    x, y = np.stack([stats[i] for i, _ in known]), np.array([q for _, q in known])
    centre, scale = x.mean(0), np.sqrt(np.maximum(x.var(0), 1e-6))
    z, n = (x - centre) / scale, quality.N
    scatter = [(z[y == c] - z[y == c].mean(0)).T @ (z[y == c] - z[y == c].mean(0)) for c in (0, 1)]
    logs = []
    everything = (np.stack(list(stats.values())) - centre) / scale
    for c in (0, 1):
        size = (y == c).sum()
        toward = max(quality.TOWARDS_POOLED, n / (n + size))
        cov = (1 - toward) * scatter[c] / size + toward * sum(scatter) / len(z)
        cov = (1 - quality.TOWARDS_ROUND) * cov + quality.TOWARDS_ROUND * max(np.trace(cov) / n, 1e-3) * np.eye(n)
        away = everything - z[y == c].mean(0)
        logs.append(np.log(size / len(z)) - 0.5 * np.linalg.slogdet(cov)[1] - 0.5 * np.einsum("ij,jk,ik->i", away, np.linalg.inv(cov), away))
    odds = logs[1] - logs[0]
    sure = np.abs(odds) > 1e-6
    want = {i for i, good, s in zip(stats, odds >= 0, sure, strict=True) if good and s}
    maybe = {i for i, s in zip(stats, sure, strict=True) if not s}
    assert out[1].columns == out[0].columns and want <= ids(out[1]) <= want | maybe


def test_near_copies_leave_the_least_of_each_group(stages):
    out, _ = stages
    sets = {r["doc_id"]: shingles(r["text"]) for r in out[1].collect()}
    root = {i: i for i in sets}

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    names = sorted(sets)
    for k, i in enumerate(names):
        for j in names[:k]:
            a, b = sets[i], sets[j]
            if a and b and 100 * len(a & b) >= 75 * len(a | b):
                x, y = sorted((find(i), find(j)))
                root[y] = x
    assert out[2].columns == out[0].columns and ids(out[2]) == {i for i in names if find(i) == i}


def test_leaks_go_and_clean_documents_stay(spark, stages):
    out, _ = stages
    items = [decontamination._hashes([r["text"]])[0] for r in spark.read.parquet(f"{SF}/benchmark.parquet").collect()]
    sure, possible = set(), set()
    for r in out[2].collect():
        w = decontamination._hashes([r["text"]])[0]
        for own in items:
            best = max((decontamination.common_words(own, w[a : a + len(own) + 8]) for a in range(0, max(1, len(w) - len(own) + 9), 4)), default=0)
            if best >= decontamination.STRICT * len(own):
                sure.add(r["doc_id"])
            wide = max((decontamination.common_words(own, w[a : a + 3 * len(own) + 40]) for a in range(0, max(1, len(w)), 20)), default=0)
            if wide >= decontamination.LOOSE * len(own):
                possible.add(r["doc_id"])
    gone = ids(out[2]) - ids(out[3])
    assert gone <= possible and len(sure & gone) >= 0.95 * len(sure)


def test_mix_is_the_one_sql_gives(stages):
    out, root = stages
    con = duckdb.connect()
    con.execute(f"create view documents as select * from '{root}/benchmark_leaks/*.parquet'")
    want = {i: t // s for i, s, _, _, t in con.execute(mixing.oracle()).fetchall() if t}
    got = {r["doc_id"]: r["count"] for r in out[4].groupBy("doc_id").count().collect()}
    assert out[4].columns == out[0].columns and got == want


def test_shards_hold_every_text_once(stages):
    out, _ = stages
    shards = out[5].orderBy("shard").collect()
    flat = np.concatenate([np.frombuffer(s["payload"], np.uint16) for s in shards]).reshape(-1, training_order.LENGTH)
    stream = flat[training_order.permuted(np.arange(len(flat)), len(flat))].ravel()
    enc = training_order.encoder(open(training_order.VOCABULARY, "rb").read())
    cuts = np.flatnonzero(stream == training_order.END)
    texts = [enc.decode(part[part != training_order.END].tolist()) for part in np.split(stream, cuts + 1)]
    want = sorted(r["text"] or "" for r in out[4].collect())
    assert sorted(texts[: len(want)]) == want and not any(texts[len(want) :])


def test_run_is_the_chain_of_its_stages(spark, stages):
    out, _ = stages
    read = lambda df: sorted((r["shard"], r["crc32"]) for r in df.collect())
    assert read(corpus_pipeline.run(spark, SF)) == read(out[5])
