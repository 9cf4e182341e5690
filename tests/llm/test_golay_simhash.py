import random

import numpy as np
import pyarrow as pa
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from sketchpress.llm import golay_simhash as G
from sketchpress.llm.components import connected_components


def test_two_errors_always_leave_a_shared_codeword():
    words = np.array([s for s in range(2048)])  # one word of each coset; the code is linear, so they stand for all
    errors = [0, *(1 << i for i in range(23)), *(1 << i | 1 << j for i in range(23) for j in range(i))]
    index, valid = G.codeword_indices(words)
    for e in errors:
        other, ok = G.codeword_indices(words ^ e)
        shared = (index[:, :, None] == other[:, None, :]) & valid[:, :, None] & ok[:, None, :]
        assert shared.any(axis=(1, 2)).all()
    assert sorted(set(valid.sum(1))) == [1, 6]


@settings(max_examples=60, deadline=None)
@given(st.integers(0, 2**32), st.integers(0, 11))
def test_pigeonhole_guarantee(seed, n):
    rng = random.Random(seed)
    a = rng.getrandbits(115)
    b = a
    for bit in rng.sample(range(115), n):
        b ^= 1 << bit
    def prints(x):  # undo segments()
        s = [x >> 23 * i & (1 << 23) - 1 for i in range(5)]
        return [s[0] | s[1] << 23 | (s[4] & (1 << 18) - 1) << 46, s[2] | s[3] << 23 | (s[4] >> 18) << 46, 0, 0]
    p = np.array([prints(a), prints(b)], dtype=np.uint64)
    keys, count = G.search_keys(p)
    assert set(keys[: count[0]]) & set(keys[count[0] :])


def test_components(spark):
    edges = [(1, 2), (2, 3), (9, 8), (8, 7), (7, 3), (20, 21), (21, 20), (30, 30), (None, 4)] + [(100 + i, 101 + i) for i in range(40)]
    got = {r.node: r.root for r in connected_components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**dict.fromkeys([1, 2, 3, 7, 8, 9], 1), 20: 20, 21: 20, **{100 + i: 100 for i in range(41)}}
    assert connected_components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_recall_against_brute_force(spark, small):
    docs = spark.read.parquet(f"{small}/documents.parquet")
    rows = G.fingerprints(docs).toPandas()
    p = rows[["f0", "f1", "f2", "f3"]].to_numpy().view(np.uint64)
    ids, root = rows.doc_id.to_numpy(), {int(i): int(i) for i in rows.doc_id}
    def find(x):
        while root[x] != x:
            x = root[x]
        return x
    for i in range(len(p)):
        for j in np.flatnonzero(G._near(p[i + 1 :], p[i])) + i + 1:
            a, b = sorted((find(int(ids[i])), find(int(ids[j]))))
            root[b] = a
    want = {i: find(i) for i in root if find(i) != i}
    got = {r.doc_id: r.duplicate_of for r in G.near_duplicates(docs).collect()}
    assert len(want) > 50
    assert sum(want.get(i) == r for i, r in got.items()) >= 0.9 * len(want)
    assert set(got) <= set(want)
    left = G.drop_near_duplicates(docs)
    assert left.count() == docs.count() - len(got) and left.columns == docs.columns


def test_large_buckets_and_ties(spark):
    base = [f"w{i}" for i in range(200)]
    rng = random.Random(1)
    rows = [(i, " ".join([w if rng.random() > 0.01 else f"x{rng.random()}" for w in base]), "a") for i in range(300)]
    rows += [(1000 + i, "exactly the same text", "b") for i in range(50)] + [(1000, "exactly the same text", "c")] * 2
    rows += [(2000, None, None), (2001, "", None), (2002, "...", None), (2003, "...", None), (None, "exactly the same text", None)]
    rows += [(3000, "long " * 400_000, None), (3001, "long " * 400_000, None)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, duplicate_of string")
    got = {r.doc_id: r.duplicate_of for r in G.near_duplicates(docs).collect()}
    assert got == {**{i: 0 for i in range(1, 300)}, **{1000 + i: 1000 for i in range(1, 50)}, 3001: 3000}
    left = G.drop_near_duplicates(docs)
    assert sorted(-1 if r.doc_id is None else r.doc_id for r in left.collect()) == [-1, 0, 1000, 2000, 2001, 2002, 2003, 3000]
    assert G.near_duplicates(docs.limit(0)).count() == 0


def test_a_pair_is_found_wherever_its_errors_lie():
    rng = np.random.default_rng(2)
    a = rng.integers(0, 2**63, 4, dtype=np.int64)

    def found(b):
        words = {f"f{k}": [a[k], b[k]] for k in range(4)}
        batch = pa.RecordBatch.from_pydict({"key": pa.array([5, 5], pa.int32()), "doc_id": [1, 2], "label": [1, 2], **words})
        return [x.to_pylist() for x in G._candidates(iter([batch]))]

    for word in range(4):
        b = a.copy()
        for bit in range(G.MAX_DISTANCE):
            b[word] ^= np.int64(1 << bit)
            assert found(b) == [[{"a": 1, "b": 2}]], (word, bit)
        b[3 - word] ^= np.int64(1)
        assert not found(b)


def test_recall_of_planted_distances(spark):
    """Pairs at each distance to MAX_DISTANCE with errors at random places: all that share a key are found."""
    rng = random.Random(3)
    pairs, shared = [], set()
    for n in range(600):
        a = [rng.getrandbits(64) for _ in range(4)]
        b = list(a)
        for bit in rng.sample(range(256), 24 + n % 15):
            b[bit // 64] ^= 1 << bit % 64
        keys, count = G.search_keys(np.array([a, b], dtype=np.uint64))
        if set(keys[: count[0]]) & set(keys[count[0] :]):
            shared.add(2 * n + 1)
        pairs += [(2 * n, a), (2 * n + 1, b)]
    table = [(i, *np.array(f, dtype=np.uint64).view(np.int64).tolist()) for i, f in pairs]
    prints = spark.createDataFrame(table, "doc_id long, f0 long, f1 long, f2 long, f3 long")
    with pytest.MonkeyPatch.context() as m:
        m.setattr(G, "fingerprints", lambda docs: prints)
        got = {r.doc_id: r.duplicate_of for r in G.near_duplicates(prints).collect()}
    assert got == {i: i - 1 for i in shared}
    assert len(shared) >= 0.9 * len(pairs) / 2


def test_the_same_row_of_a_repeated_document_stays(spark):
    rows = [(1, "one and the same text", "b"), (1, "one and the same text", "a"), (1, "another text of its own", "c"), (2, None, "d"), (2, None, "d"), (None, "x", "e"), (None, "x", "f")]
    for order in (rows, rows[::-1]):
        left = G.drop_near_duplicates(spark.createDataFrame(order, "doc_id long, text string, row string").repartition(3))
        assert left.columns == ["doc_id", "text", "row"]
        got = sorted(map(repr, (tuple(r) for r in left.collect())))
        assert got == sorted(map(repr, [(1, "one and the same text", "a"), (1, "another text of its own", "c"), (2, None, "d"), (None, "x", "e"), (None, "x", "f")]))
