import corpus_pipeline
import __spark_entry__ as entry


def test_all_ten_and_the_pipeline_are_registered():
    names = entry.queries()
    assert all(any(n.startswith(f"op{k}_") for n in names) for k in range(1, 11)) and "pipeline" in names
    assert set(entry.oracle_sql()) <= set(names)


def test_pipeline_stages(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    sizes, columns = [docs.count()], docs.columns
    for name, stage in corpus_pipeline.STAGES[:3]:
        docs = corpus_pipeline.materialise(stage(spark, docs, sf_dir), name)
        assert docs.columns == columns
        sizes.append(docs.count())
    assert sizes[0] > sizes[1] > sizes[2] >= sizes[3] > 0.5 * sizes[0]
    assert corpus_pipeline.run(spark, sf_dir).count() > 0


def test_stages_on_odd_rows_and_empty_tables(spark, make_docs, sf_dir):
    rows = [(1, None), (2, ""), (3, "a b c d e f g"), (3, "a b c d e f g"), (None, "a b c d e f g"), (4, "word " * 30_000), (5, "one", None)]
    odd = make_docs(rows)
    empty = odd.limit(0)
    for name, stage in corpus_pipeline.STAGES[:-1]:
        for docs in (odd, empty):
            out = stage(spark, docs, sf_dir)
            assert out.columns == docs.columns, name
            assert (out.count() == 0) == (docs is empty), name
    shards = corpus_pipeline.STAGES[-1][1]
    assert shards(spark, empty, sf_dir).count() == 0 and shards(spark, odd, sf_dir).count() == 1
