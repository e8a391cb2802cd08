import pytest


@pytest.fixture(scope="session")
def docs_schema():
    return "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="session")
def make_docs(spark, docs_schema):
    """Documents from (id, text) or (id, text, source) tuples, with columns whose names clash with internal ones."""

    def make(rows, extra=True):
        from pyspark.sql import functions as F

        full = [(r[0], r[1], "en", r[2] if len(r) > 2 else "s", len(r[1] or "")) for r in rows]
        df = spark.createDataFrame(full, docs_schema)
        if extra:
            for name in ("id", "class", "size", "rank", "band", "seed", "line", "copies", "target"):
                df = df.withColumn(name, F.lit(f"other {name}"))
        return df

    return make
