import numpy as np
import pytest

from sketchpress.llm import quality_neighbours as Q

SCHEMA = "doc_id long, text string, keep string, extra int"


def test_held_out_accuracy(spark, small):
    docs, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    half = labels.where("doc_id % 2 = 0")
    out = Q.classify(docs.select("doc_id", "text"), Q.fit(docs, half)).join(labels.where("doc_id % 2 = 1"), "doc_id").toPandas()
    bad, good = out[out.quality == 0], out[(out.quality == 1) & (out.toxic == 0)]
    assert (~bad.keep).mean() >= 0.85  # 180 voters; 0.99 with the 4,096 that larger tables give
    assert good.keep.mean() >= 0.98


def test_same_as_brute_force(spark, tiny):
    docs, labels = spark.read.parquet(f"{tiny}/documents.parquet"), spark.read.parquet(f"{tiny}/labels.parquet")
    model = Q.fit(docs, labels)
    rows = {r.doc_id: r for r in Q.classify(docs.select("doc_id", "text"), model).collect()}
    for r in docs.select("doc_id", "text").collect():
        place = {int(t): i for i, t in enumerate(model.terms)}
        terms, n = Q.document_terms(next(Q._documents([r.text]))[0])
        counts = {place[t]: c for t, c in zip(terms.tolist(), n.tolist()) if t in place}
        point = sum(((c if model.terms[i] <= 1 else np.log1p(c)) * float(model.idf[i]) * model.axes[i].astype(float) for i, c in counts.items()), np.zeros(model.axes.shape[1]))
        point /= max(np.linalg.norm(point), 1e-9)
        cosine = np.round((point * model.vectors).sum(1), Q.DIGITS)
        near = (cosine >= np.sort(cosine)[-Q.NEIGHBOURS]) & (cosine > 0)
        assert rows[r.doc_id].quality_score == pytest.approx((cosine * model.quality)[near].sum() / cosine[near].sum(), abs=2e-4)


def test_edge_rows(spark):
    rows = [(1, None, "x", 1), (1, "", "x", 1), (2, "good words here", "x", 2), (2, "good words here", "x", 2), (None, "bad ### junk", None, None), (3, "word " * 300_000, "x", 3), (4, "zzz", "x", 4)]
    docs = spark.createDataFrame(rows, SCHEMA)
    labels = spark.createDataFrame([(2, 1, 0), (2, 1, None), (None, 0, 0), (3, None, 1)], "doc_id long, quality int, toxic int")
    out = Q.classify(docs, Q.fit(docs, labels))
    assert out.columns == ["doc_id", "text", "extra", "quality_score", "toxic_score", "keep"]
    got = {(r.doc_id, (r.text or "")[:9], r.keep) for r in out.collect()}
    assert got == {(1, "", False), (2, "good word", True), (None, "bad ### j", True), (3, "word word", True), (4, "zzz", True)}
    assert Q.classify(docs.limit(0), Q.fit(docs, labels)).count() == 0
    assert Q.classify(docs, Q.fit(docs, labels.limit(0))).where("keep").count() == 5


def test_held_out_toxicity(spark, small):
    docs, labels = spark.read.parquet(f"{small}/documents.parquet"), spark.read.parquet(f"{small}/labels.parquet")
    model = Q.fit(docs, labels.where("doc_id % 2 = 0"))
    out = Q.classify(docs.select("doc_id", "text"), model).join(labels.where("doc_id % 2 = 1"), "doc_id").toPandas()
    found = out.toxic_score >= Q.TOXIC_THRESHOLD
    assert found[out.toxic == 1].mean() >= 0.6  # of 16 toxic voters; 0.83 with the 218 of half of sf0.1's labels
    assert found[out.toxic == 0].mean() <= 0.01
    assert not out.keep[found].any()


def test_labels_of_other_types(spark, tiny):
    docs, labels = spark.read.parquet(f"{tiny}/documents.parquet"), spark.read.parquet(f"{tiny}/labels.parquet")
    wide = labels.select(*[labels[c].cast("bigint") for c in labels.columns])
    narrow = docs.select(docs["doc_id"].cast("int"), "text")
    rows = lambda x: sorted(map(repr, x.drop("text").collect()))
    assert rows(Q.classify(narrow, Q.fit(narrow, wide))) == rows(Q.classify(docs.select("doc_id", "text"), Q.fit(docs, labels)))
