from collections import Counter, defaultdict

from pyspark.sql import functions as F

from sketchpress.llm import catalog
from sketchpress.llm import source_mixing as S

SCHEMA = "doc_id long, text string, source string, tokens string, _other int"


def test_sql(same_as_sql, small):
    same_as_sql(catalog.op6_source_mixing, catalog.OP6_SQL, small)


def test_budgets_and_order(spark):
    docs = spark.createDataFrame([(i, "w " * (1 + i % 7), "big" if i % 10 else "small", "x", i) for i in range(2000)], SCHEMA)
    weights = {"big": 1, "small": 3, "absent": 5}
    rows = S._drawn(docs, F.lit(0.5), None, 3, ["_tokens", "_key", "_id"]).collect()
    taken = {r.doc_id: r._copies for r in S.copies(docs, 9000, weights, F.lit(0.5), 3).collect()}
    for name, budget in (("big", 2250), ("small", 6750)):
        own = sorted((r._key, r.doc_id, r._tokens) for r in rows if r.source == name)
        total = sum(t for *_, t in own)
        upto, want = 0, {}
        for _, i, t in own:
            upto += t
            want[i] = budget // total + (upto <= budget % total)
        assert {i: n for i, n in want.items() if n} == {i: n for i, n in taken.items() if (i % 10 > 0) == (name == "big")}


def test_heavier_documents_come_first(spark):
    docs = spark.createDataFrame([(i, "one two", "s", "x", i % 2) for i in range(4000)], SCHEMA)
    weight = F.when(F.col("_other") == 1, 1.0).otherwise(0.25)
    n = Counter(r._other for r in S.copies(docs, 1600, {"s": 1}, weight).collect())
    assert n[0] + n[1] == 800 and 2.5 < n[1] / n[0] < 5


def test_default_budget_takes_all(spark):
    docs = spark.createDataFrame([(i, "w " * (1 + i % 5), "hot" if i % 4 else f"s{i % 16}", "x", i) for i in range(800)], SCHEMA)
    out = S.mix(docs)
    assert out.columns == docs.columns and {r.doc_id for r in out.collect()} == set(range(800))
    tokens, roots = defaultdict(int), defaultdict(int)
    for r in out.collect():
        tokens[r.source] += len(r.text.split())
    for r in docs.collect():
        roots[r.source] += len(r.text.split())
    share = {s: -(-(n**0.5) // 1) for s, n in roots.items()}
    for s in tokens:
        assert abs(tokens[s] / sum(tokens.values()) - share[s] / sum(share.values())) < 0.01


def test_edge_rows(spark):
    rows = [(1, None, "a", None, 1), (2, "", "a", None, 1), (3, "one two", None, None, 1), (None, "x", "a", None, 1), (None, "x", "a", None, 1), (4, "y " * 300_000, "a", None, None), (4, "z", "b", None, 0), (4, "z", "b", None, 0)]
    docs = spark.createDataFrame(rows, SCHEMA)
    assert Counter((r.doc_id, r.source) for r in S.mix(docs).collect()).keys() == {(3, None), (None, "a"), (4, "a"), (4, "b")}
    assert S.mix(docs.limit(0)).count() == 0 and S.mix(docs, 0).count() == 0
    assert {(r.doc_id, r._copies) for r in S.copies(docs, 1, {"b": 1}, F.lit(None)).collect()} == set()
    assert [(r.doc_id, r._copies) for r in S.copies(docs, 5, {"b": 1}, F.lit(-1.0)).collect()] == [(4, 2), (4, 2)]


def test_columns_of_any_name_stay_as_they_are(spark):
    names = ["epochs", "digit", "last", "source_", "_tokens", "_copies", "key", "id", "n", "plan", "of", "row"]
    schema = "doc_id long, text string, source string, " + ", ".join(f"{n} int" for n in names)
    docs = spark.createDataFrame([(i, "w " * (1 + i % 5), "big" if i % 3 else "small", *range(88, 88 + len(names))) for i in range(60)], schema)
    plain = docs.select("doc_id", "text", "source")
    mixed = S.mix(docs)
    assert mixed.columns == docs.columns
    assert {tuple(r)[3:] for r in mixed.collect()} == {tuple(range(88, 88 + len(names)))}
    assert Counter(r.doc_id for r in mixed.collect()) == Counter(r.doc_id for r in S.mix(plain).collect())
    copied = S.copies(docs, 100)
    assert copied.columns == [c for c in docs.columns if c not in ("_tokens", "_copies")] + ["_tokens", "_copies"]
    assert {(r.doc_id, r._tokens, r._copies) for r in copied.collect()} == {(r.doc_id, r._tokens, r._copies) for r in S.copies(plain, 100).collect()}
