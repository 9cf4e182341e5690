import random
import re
from collections import defaultdict

import pytest

from sketchpress.llm import repeated_windows as R


def brute_force(rows, window):
    places = defaultdict(set)
    for doc_id, text in rows:
        words = re.findall(rb"[0-9a-z\x80-\xff]+", (text or "").encode().lower())
        for p in range(len(words) - window + 1):
            places[tuple(words[p : p + window])].add((doc_id, p))
    covered = defaultdict(set)
    for where in places.values():
        if len(where) > 1:
            for doc_id, p in where:
                covered[doc_id, (doc_id, p) == min(where)].update(range(p, p + window))
    return dict(covered)


def words_of(result):
    covered = defaultdict(set)
    for r in result.collect():
        covered[r.doc_id, r.kept].update(range(r.start_word, r.end_word))
    return dict(covered)


@pytest.mark.parametrize("window", [16, 23, 50])
def test_same_as_brute_force_on_made_texts(spark, window):
    rng = random.Random(window)
    passages = [" ".join(f"p{rng.randrange(60)}" for _ in range(n)) for n in (15, 16, 22, 23, 49, 50, 51, 90)]
    rows = []
    for i in range(120):
        parts = [" ".join(f"w{rng.randrange(4000)}" for _ in range(rng.randrange(60))) for _ in range(4)]
        parts += rng.sample(passages, 2) + (["Tick! " * rng.randrange(80)] if i % 10 == 0 else [])
        rng.shuffle(parts)
        rows.append((i, "\n".join(parts)))
    docs = spark.createDataFrame(rows, "doc_id long, text string").repartition(5)
    want = brute_force(rows, window)
    for held in (R.HELD, 3, 0):  # all buckets in tasks, small ones, none
        assert words_of(R.repeated_spans(docs, window, held)) == want


def test_same_as_brute_force_on_documents(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    assert words_of(R.repeated_spans(docs)) == brute_force(rows, R.WINDOW)


def test_cut_and_edge_rows(spark):
    passage = " ".join(f"word{i}" for i in range(60))
    rows = [
        (1, f"Start here. {passage}, end one", 0, "a"), (2, f"Ünd start. {passage}\nend two", 0, "b"), (3, passage, 0, "c"),
        (4, None, None, None), (5, "", 0, None), (None, passage, 7, None), (6, "short text", 10, None), (7, "...", 3, None),
        (8, "a b " * 100_000, 0, None), (1, f"Start here. {passage}, end one", 0, "a"),
    ]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_chars long, spans string")
    out = R.cut_repeats(docs)
    assert out.columns == docs.columns
    got = sorted(((r.doc_id or 0, r.text, r.n_chars) for r in out.where("doc_id is null or doc_id <> 8").collect()), key=str)
    one = f"Start here. {passage}, end one"
    assert got == sorted([(1, one, 0), (1, one, 0), (2, "Ünd start. two", 14), (4, None, None), (5, "", 0), (0, passage, 7), (6, "short text", 10), (7, "...", 3)], key=str)
    assert out.where("doc_id = 8").first().text == "a b "
    assert R.cut_repeats(docs.limit(0)).count() == 0 and R.repeated_spans(docs.limit(0)).count() == 0
    again = R.cut_repeats(out)
    assert again.count() == out.count()


def test_texts_that_share_an_id(spark):
    passage = " ".join(f"word{i}" for i in range(60))
    rows = [(1, f"a b c {passage} one", 5), (1, f"{passage} two", 6), (2, "short", 7), (1, "x", 8), (1, f"a b c {passage} one", 5), (3, f"{passage}", 9)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, _text int").repartition(3)
    for held in (R.HELD, 0):
        found = sorted(tuple(r)[:1] + tuple(r)[2:] for r in R.document_spans(docs, held=held).selectExpr("doc_id", "version", "inline(spans)").select("doc_id", "version", "start_word", "end_word", "kept").collect())
        assert len(found) == 3 and sum(k for *_, k in found) == 1 and found[-1] == (3, 0, 60, False)
        out = R.cut_repeats(docs, held=held)
        assert out.columns == docs.columns
        left = sorted((r.doc_id, r.text, r._text) for r in out.collect())
        assert sum(passage in t for _, t, _ in left) in (1, 2)  # the first version may be the repeated row
        assert {(2, "short", 7), (1, "x", 8)} <= set(left) and not [x for x in left if x[0] == 3]


def test_columns_of_any_name_stay_as_they_are(spark):
    names = ["_text", "spans", "span_doc", "version", "start", "left_text", "place"]
    passage = " ".join(f"word{i}" for i in range(60))
    docs = spark.createDataFrame([(i, f"{passage} {i}", *range(7)) for i in range(4)], "doc_id long, text string, " + ", ".join(f"{n} int" for n in names))
    out = R.cut_repeats(docs).orderBy("doc_id").collect()
    assert [tuple(r) for r in out] == [(0, f"{passage} 0", *range(7)), *((i, str(i), *range(7)) for i in (1, 2, 3))]
