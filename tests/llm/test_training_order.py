import numpy as np
import pytest

from pairjoin.llm import training_order as order


@pytest.mark.parametrize("n", [1, 2, 3, 100, 4097])
def test_permutation_and_its_inverse(n):
    slots = order.permuted(np.arange(n), n)
    assert sorted(slots.tolist()) == list(range(n))
    assert order.permuted(slots, n, forward=False).tolist() == list(range(n))
    if n > 50:
        assert (slots != np.arange(n)).mean() > 0.9 and (order.permuted(np.arange(n), n, key=1) != slots).any()


ROWS = [(i, f"Text number {i} with words, <|endoftext|> and more. " * (i % 7)) for i in range(60)] + [(100, None), (101, ""), (102, "é ü 漢字 " * 2000), (3, "again"), (3, "again")]


def test_round_trip(make_docs):
    docs = make_docs(ROWS)
    shards = order.training_shards(docs, length=64, shard_rows=16).orderBy("shard").collect()
    flat = np.concatenate([np.frombuffer(s["payload"], np.uint16) for s in shards]).reshape(-1, 64)
    n = len(flat)
    assert all(s["n_sequences"] == 16 and s["first_slot"] == s["shard"] * 16 for s in shards[:-1]) and sum(s["n_sequences"] for s in shards) == n
    stream = flat[order.permuted(np.arange(n), n)].ravel()
    enc, texts, own = order.encoder(open(order.VOCABULARY, "rb").read()), [], []
    for t in stream.tolist():
        if t == order.END:
            texts.append(enc.decode(own))
            own = []
        else:
            own.append(t)
    padding = len(texts) - len(ROWS)
    assert not own and 0 <= padding < 64 and all(t == "" for t in texts[len(ROWS) :])
    assert sorted(texts[: len(ROWS)]) == sorted(r[1] or "" for r in ROWS)


def test_shards_do_not_depend_on_the_layout_of_the_input(spark, make_docs):
    docs = make_docs([*ROWS, (None, "no name"), (None, None), (None, "no name")])
    read = lambda d: [(r["shard"], r["crc32"], bytes(r["payload"])) for r in order.training_shards(d, length=64, shard_rows=16).orderBy("shard").collect()]
    one = read(docs)
    assert one == read(docs.repartition(3)) and one == read(docs.orderBy("text").coalesce(1))
    now = spark.conf.get("spark.sql.shuffle.partitions")
    try:
        spark.conf.set("spark.sql.shuffle.partitions", "7")
        assert one == read(docs)
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", now)


def test_resumable_reads(spark, make_docs, tmp_path):
    path = f"file://{tmp_path}/shards"
    order.write_shards(make_docs(ROWS), path, length=64, shard_rows=16)
    everything = order.read_sequences(spark, path, 0, 10**6, 64, 16)
    assert np.array_equal(order.read_sequences(spark, path, 21, 30, 64, 16), everything[21:51])


def test_empty_table(make_docs):
    assert order.training_shards(make_docs([(1, "x")]).limit(0)).count() == 0
