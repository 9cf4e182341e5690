from sketchpress.llm import catalog
from sketchpress.llm import line_frequency as L

SCHEMA = "doc_id long, text string, source string, Keep int, extra string"


def test_sql(same_as_sql, small):
    same_as_sql(catalog.op3_line_frequency, catalog.OP3_SQL, small)


def test_both_ways_agree(spark, tiny):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    limits = L.LineLimits(least_documents=2)
    sent, joined = (sorted(map(repr, L.clean(docs, limits, n).drop("text").collect())) for n in (1 << 20, 0))
    assert sent == joined and L.frequent_lines(docs, limits).count() > 0


def test_limits(spark):
    rows = [(i, f"Cookie notice {i % 10}\nown line number {i} {'x' * i}", "h", 1, "e") for i in range(20)]
    rows += [(100, "COOKIE  notice 5", "h", 1, "e"), (101, "Cookie notice 5", "other", 1, "e"), (102, "plain text of its own", None, 1, "e")]
    out = {r.doc_id: r for r in L.clean(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert out[3].kept_text == "own line number 3 xxx" and (out[3].n_lines, out[3].n_removed, out[3].keep) == (2, 1, True)
    assert (out[100].kept_text, out[100].keep) == ("", False)
    assert out[101].keep and out[102].keep


def test_edge_rows(spark):
    rows = [(1, None, "h", 1, "e"), (2, "", None, 1, "e"), (None, "a line of text", "h", 1, "e"), (3, "same same same\n" * 100_000, "h", 1, "e"), (4, "one line again", "h", 1, "e"), (4, "one line again", "h", 1, "e")]
    docs = spark.createDataFrame(rows, SCHEMA)
    for n in (0, 10):
        out = L.clean(docs, L.LineLimits(least_documents=0), n)
        assert out.columns == ["doc_id", "text", "source", "extra", "kept_text", "n_lines", "n_removed", "keep"]
        got = sorted((r.doc_id or 0, (r.kept_text or "")[:3], r.n_lines, r.n_removed, r.keep) for r in out.collect())
        assert got == [(0, "a l", 1, 0, True), (1, "", 0, 0, False), (2, "", 1, 0, False), (3, "", 100_001, 100_000, False), (4, "", 1, 1, False), (4, "", 1, 1, False)]
        assert L.clean(docs.limit(0), max_sent=n).count() == 0


def test_columns_of_any_name_stay_as_they_are(spark):
    names = ["all_chars", "kept_chars", "_lines", "_hashes", "_left", "_left_", "_key", "_bad", "_keep", "hash", "k", "line"]
    docs = spark.createDataFrame([(i, f"a line that all have\nown {i}", "h", *range(88, 88 + len(names))) for i in range(5)], "doc_id long, text string, source string, " + ", ".join(f"{n} int" for n in names))
    for n in (0, 10):
        out = L.clean(docs, L.LineLimits(least_documents=2), n)
        assert out.columns == [*docs.columns, *L._ADDED]
        assert [tuple(r)[3 : 3 + len(names)] for r in out.collect()] == [tuple(range(88, 88 + len(names)))] * 5
        assert {r.kept_text for r in out.collect()} == {f"own {i}" for i in range(5)}
