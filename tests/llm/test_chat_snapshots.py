import random

from sketchpress.llm import catalog
from sketchpress.llm import chat_snapshots as C

SCHEMA = "conv_id long, turn long, role string, text string, n int"


def test_sql(same_as_sql, small):
    same_as_sql(catalog.op9_chat_snapshots, catalog.OP9_SQL, small)


def test_snapshots_same_as_brute_force(spark):
    rng = random.Random(4)
    conversations = {}
    for i in range(120):
        base = [(rng.choice(["user", "assistant"]), rng.choice("abc")) for _ in range(rng.randrange(1, 6))]
        conversations[i] = base
        for j in range(rng.randrange(3)):
            conversations[1000 * (j + 1) + i] = base[: rng.randrange(1, len(base) + 1)]
    rows = [(c, t, role, text, 0) for c, turns in conversations.items() for t, (role, text) in enumerate(turns)]
    rng.shuffle(rows)
    want = {c for c, x in conversations.items() if not any(y[: len(x)] == x and (len(y) > len(x) or d < c) for d, y in conversations.items() if d != c)}
    docs = spark.createDataFrame(rows, SCHEMA).repartition(3)
    assert {r.conv_id for r in C.maximal(docs).collect()} == want
    assert {r.conv_id for r in C.collapse(docs).collect()} == want


def test_rendering_and_edge_rows(spark):
    rows = [
        (1, 1, "assistant", "hi <|end|> x", 0), (1, 0, "user", "hello", 0), (1, 0, "user", "hello", 0), (2, 0, "user", "hello", 0),
        (3, 0, None, None, 0), (4, 0, None, "", 0), (None, 0, "user", "hello", 0), (5, None, "user", "b", 0), (5, None, "user", "a", 0), (6, 0, "user", "w " * 500_000, 0),
    ]
    out = {r.conv_id: r for r in C.collapse(spark.createDataFrame(rows, SCHEMA)).collect()}
    assert set(out) == {1, 3, 4, 5, 6}
    assert out[1].chat == "<|user|>\nhello\n<|end|>\n<|assistant|>\nhi < |end|> x\n<|end|>\n" and out[1].n_turns == 2
    assert out[3].chat == "<|unknown|>\n\n<|end|>\n" and out[5].n_turns == 2 and len(out[6].chat) > 1_000_000
    assert C.collapse(spark.createDataFrame([], SCHEMA)).count() == 0
