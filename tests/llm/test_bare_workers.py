"""Workers need numpy and pyarrow, not this package: a driver that finds it by its own path, and workers that do not."""

import os
import subprocess
import sys

ROOT = os.path.dirname(os.path.dirname(os.path.dirname(os.path.abspath(__file__))))
SCRIPT = f"""
import sys
sys.path.insert(0, {ROOT!r})
from pyspark.sql import SparkSession, functions as F
spark = SparkSession.builder.master("local[2]").config("spark.sql.shuffle.partitions", "2").config("spark.ui.enabled", "false").getOrCreate()

def missing(batches):
    import importlib.util, pyarrow as pa
    for batch in batches:
        yield pa.RecordBatch.from_arrays([pa.array([importlib.util.find_spec("pairjoin") is None])], names=["missing"])

assert spark.range(1).mapInArrow(missing, "missing boolean").first()[0]
from pairjoin.llm import decontamination, html_text, near_dedup, quality, substring_dedup, toxicity, training_order
words = ["alpha beta gamma delta epsilon zeta eta theta iota kappa".split()[i % 10] + str(i % 7) for i in range(200)]
docs = spark.createDataFrame([(i, " ".join(words[i : i + 60 + i]), "en", "s", 1) for i in range(40)], "doc_id long, text string, lang string, source string, n_chars long")
labels = spark.createDataFrame([(i, i % 2, i % 2) for i in range(40)], "doc_id long, quality int, toxic int")
items = spark.createDataFrame([(1, "nothing of this is in any of them at all")], "item_id long, text string")
pages = spark.createDataFrame([(1, "u", "<p>One sentence of a page, with some words in it.</p>")], "page_id long, url string, html string")
assert toxicity.toxicity_scores(docs, labels).count() == 40
assert decontamination.contaminated(docs, items).count() == 0
assert decontamination.clean_documents(docs, items).count() == 40
assert quality.quality_scores(docs, labels).count() == 40
assert near_dedup.near_groups(docs).count() == 40
assert html_text.page_texts(pages).count() == 1
assert substring_dedup.repeated_passages(docs).count() > 0
assert training_order.training_shards(docs).count() == 1
print("all ran")
"""


def test_operators_run_on_workers_without_the_package(tmp_path):
    env = {k: v for k, v in os.environ.items() if k != "PYTHONPATH"} | {"PYSPARK_PYTHON": sys.executable}
    done = subprocess.run([sys.executable, "-c", SCRIPT], cwd=tmp_path, env=env, capture_output=True, text=True, timeout=600)
    assert "all ran" in done.stdout, done.stderr[-3000:]
