import base64
import re
from collections import Counter

import pytest
import tiktoken

import corpus_pipeline as P
from sketchpress.llm import golay_simhash as G
from sketchpress.llm import lexicon_bpe as L
from sketchpress.llm.store import kept

from tests.llm.test_repeated_windows import brute_force


@pytest.fixture(scope="module")
def stages(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    out = [docs]
    for _, stage in P.STAGES:
        out.append(kept(stage(spark, out[-1], tiny)))
    return out


def test_stages_by_name_and_columns(stages):
    assert len(P.STAGES) == 5
    assert all(s.columns == stages[0].columns for s in stages[:-1])


def test_quality_keeps_clean_documents(spark, tiny, stages):
    labels = spark.read.parquet(f"{tiny}/labels.parquet").where("quality = 1")
    labels = labels.where("toxic = 0")
    good = stages[0].join(labels, "doc_id", "left_semi")
    assert stages[1].join(labels, "doc_id", "left_semi").count() >= 0.97 * good.count()
    assert stages[1].count() < stages[0].count()


def test_one_document_of_each_group_stays(stages):
    before, after = ({r.doc_id for r in s.collect()} for s in stages[1:3])
    pairs = {r.doc_id: r.duplicate_of for r in G.near_duplicates(stages[1]).collect()}
    assert before - after == set(pairs) and set(pairs.values()) <= after


def test_no_passage_is_left_twice(stages):
    rows = [(r.doc_id, r.text) for r in stages[3].collect()]
    covered = brute_force(rows, 50)
    assert not [k for k in covered if not k[1]]
    assert {i for i, _ in rows} <= {r.doc_id for r in stages[2].collect()}


def test_mix_takes_every_document(stages):
    n = Counter(r.doc_id for r in stages[4].collect())
    assert set(n) == {r.doc_id for r in stages[3].collect() if re.search(r"\S", r.text or "")}
    assert max(n.values()) > 1


def test_encoding_is_exact(stages):
    reference = tiktoken.Encoding("own", pat_str=L.PATTERN, mergeable_ranks=L.read_ranks(), special_tokens={})
    texts = {r.doc_id: r.text for r in stages[4].collect()}
    rows = stages[5].collect()
    assert len(rows) == stages[4].count()
    assert all(r.decodes for r in rows)
    assert all(r.ids == reference.encode_ordinary(texts[r.doc_id]) and r.n_tokens == len(r.ids) for r in rows)


def test_run_gives_the_last_stage(spark, tiny, stages):
    key = lambda rows: sorted((r.doc_id, tuple(r.ids)) for r in rows)
    assert key(P.run(spark, tiny).collect()) == key(stages[5].collect())


def test_edge_rows(spark, tmp_path):
    rows = [(1, None, "en", "a", 0, 1), (2, "", "en", None, None, 1), (None, "some words here", None, "a", 3, None), (3, "tie " * 3, "en", "b", 1, 2), (3, "tie " * 3, "en", "b", 1, 2), (4, "x y " * 100_000, "en", "b", 1, 2)]
    schema = "doc_id long, text string, lang string, source string, n_chars long, keep int"
    for n, data in enumerate((rows, rows[:0])):
        folder = tmp_path / str(n)
        spark.createDataFrame(data, schema).write.parquet(f"{folder}/documents.parquet")
        spark.createDataFrame([], "doc_id long, quality int, toxic int").write.parquet(f"{folder}/labels.parquet")
        assert {r.doc_id for r in P.run(spark, str(folder)).collect()} == ({None, 3, 4} if data else set())


def test_mix_weighs_by_the_labels(spark, tmp_path):
    docs = spark.createDataFrame([(i, f"w{i} " * 20, "en", "a" if i < 2000 else "b", 1) for i in range(2200)], "doc_id long, text string, lang string, source string, n_chars long")
    spark.createDataFrame([(i, i % 2, 0) for i in range(2200)], "doc_id long, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    mixed = P.mix_sources(spark, docs, str(tmp_path))
    assert mixed.columns == docs.columns
    n = Counter(r.doc_id for r in mixed.collect())
    assert set(n) == set(range(2200))
    again = [i for i in n if i >= 2000 and n[i] == max(n[j] for j in range(2000, 2200))]
    assert 0 < len(again) < 200 and sum(i % 2 for i in again) > 0.6 * len(again)


def test_texts_that_do_not_decode_stay(spark, tmp_path):
    ranks = {bytes([b]): b for b in range(256) if b != ord("q")}
    path = tmp_path / "bytes.tiktoken"
    path.write_bytes(b"".join(base64.b64encode(t) + b" %d\n" % r for t, r in ranks.items()))
    docs = spark.createDataFrame([(1, "plain", "a"), (2, "quite", "a"), (3, "plain too", "b")], "doc_id long, text string, source string")
    assert {(r.doc_id, r.decodes) for r in P.encode(spark, docs, "", str(path)).collect()} == {(1, True), (2, False), (3, True)}


def test_columns_of_any_name_stay_as_they_are(spark, tiny, tmp_path):
    names = ["keep", "quality_score", "_quality", "judged", "label", "epochs", "digit", "_text", "spans", "own_keep"]
    docs = spark.read.parquet(f"{tiny}/documents.parquet").where("doc_id < 40").selectExpr("*", *[f"{i} as {n}" for i, n in enumerate(names)])
    for _, stage in P.STAGES[:-1]:
        docs = kept(stage(spark, docs, tiny))
        assert {tuple(r) for r in docs.select(*names).collect()} == {tuple(range(len(names)))}
