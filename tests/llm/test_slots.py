import random
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

import corpus_pipeline as P
from sketchpress.llm import repeated_windows as R
from sketchpress.llm import slots
from sketchpress.llm import source_mixing as S

from tests.llm.test_repeated_windows import brute_force, words_of


def shuffled(spark, run):
    """Bytes that all stages of run() write for a shuffle."""
    context, gateway = spark.sparkContext._jsc.sc(), spark.sparkContext._gateway
    java = gateway.jvm.java.util.ArrayList

    def total():
        context.listenerBus().waitUntilEmpty()
        stages = context.statusStore().stageList(java(), False, False, gateway.new_array(gateway.jvm.double, 0), java())
        return sum(stages.apply(i).shuffleWriteBytes() for i in range(stages.size()))

    before = total()
    run()
    return total() - before


@pytest.fixture()
def few_slots(monkeypatch):
    monkeypatch.setattr(slots, "SLOT_BITS", 7)


def test_every_hash_is_found_and_few_others(spark):
    rng = np.random.default_rng(1)
    own, others = (rng.integers(-(2**63), 2**63, 20_000) for _ in range(2))
    words = slots.read_slots(slots.write_slots(spark.createDataFrame([(int(x),) for x in own], "h long"), F.col("h")))
    assert slots.in_slots(words, own).all() and slots.in_slots(words, others).mean() < 0.001
    assert not slots.read_slots(slots.write_slots(spark.createDataFrame([], "h long"), F.col("h"))).any()


def test_suffixes_that_stand_alone_are_not_sent(spark):
    rng = random.Random(2)
    passage = " ".join(f"p{i}" for i in range(70))
    rows = [(i, " ".join(f"w{rng.randrange(10**6)}" for _ in range(2000)) + (f" {passage}" if i % 20 == 0 else "")) for i in range(100)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    found = []
    assert shuffled(spark, lambda: found.append(words_of(R.repeated_spans(docs)))) < 2 * 100 * 2000  # a window's hash alone has 8 bytes
    assert found == [brute_force(rows, R.WINDOW)]


def test_windows_are_found_where_slots_are_shared(spark, few_slots):
    rng = random.Random(3)
    passages = [" ".join(f"p{rng.randrange(40)}" for _ in range(60)) for _ in range(8)]
    rows = [(i, " ".join([*(f"w{rng.randrange(10**6)}" for _ in range(80)), *rng.sample(passages, 2)])) for i in range(60)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    for held in (R.HELD, 3):
        assert words_of(R.repeated_spans(docs, held=held)) == brute_force(rows, R.WINDOW)


def test_mix_does_not_send_texts(spark, tmp_path):
    rng = random.Random(4)
    docs = [(i, rng.randbytes(4000).hex(), "en", f"s{i % 3 * (i % 2)}", 1) for i in range(1500)]
    spark.createDataFrame(docs, "doc_id long, text string, lang string, source string, n_chars long").repartition(4).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(i, i % 2, 0) for i in range(1500)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    limit = "spark.sql.autoBroadcastJoinThreshold"
    spark.conf.set(limit, "8k")  # labels are larger
    try:
        out = []
        sent = shuffled(spark, lambda: out.extend(P.mix_sources(spark, spark.read.parquet(f"{tmp_path}/documents.parquet"), str(tmp_path)).collect()))
    finally:
        spark.conf.unset(limit)
    assert sent < 0.1 * sum(len(text) for _, text, *_ in docs)
    assert {tuple(r) for r in out} == set(docs)


@pytest.mark.parametrize("bits", [7, 27])
def test_mix_takes_what_copies_says(spark, monkeypatch, bits):
    monkeypatch.setattr(slots, "SLOT_BITS", bits)
    rng = random.Random(5)
    rows = [(i if i % 50 else None, "w " * rng.randrange(6), rng.choice(["a", "a", "a", "b", None]), i) for i in range(1, 600)]
    rows += [(7, "x " * 30, "a", -1), (7, "x " * 300, "a", -2), (7, "", "a", -3), (8, " ", "b", -4), (9, None, "b", -5), (-(2**63), "y z", "a", -6)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, source string, at int").repartition(3)
    label = {i: [None, 0.25, 1.0, -3.0][i % 4] for i in range(0, 600) if i % 5}
    weights = spark.createDataFrame(list(label.items()), "doc_id long, weight double")
    joined = docs.join(weights.withColumnRenamed("doc_id", "d"), F.col("doc_id") == F.col("d"), "left")
    for budget, weight_of in ((None, None), (700, {"a": 2, "b": 1}), (1, None)):
        for own in (None, F.lit(0.5)):
            n = F.size(F.array_remove(F.split(F.coalesce("text", F.lit("")), "[ \\t\\r\\n]+"), ""))
            both = F.coalesce("weight", n / (n + 50) if own is None else own)
            want = {r.at: r._copies for r in S.copies(joined, budget, weight_of, both).collect()}
            assert Counter(r.at for r in S.mix(docs, budget, weight_of, own, weights=weights).collect()) == want
            want = {r.at: r._copies for r in S.copies(docs, budget, weight_of, own).collect()}
            assert Counter(r.at for r in S.mix(docs, budget, weight_of, own).collect()) == want
