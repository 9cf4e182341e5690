import random

import numpy as np
import pytest
import regex
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st

from sketchpress.llm import lexicon_bpe as L

RANKS = L.read_ranks()
MERGES = L.Merges(RANKS)
REFERENCE = tiktoken.Encoding("own", pat_str=L.PATTERN, mergeable_ranks=RANKS, special_tokens={})


@settings(max_examples=300, deadline=None)
@given(st.text())
def test_merging_is_exact(text):
    ids, exact = L.Encoder(MERGES).encode(text)
    assert exact and ids.tolist() == REFERENCE.encode_ordinary(text)


def test_long_words_and_pieces():
    rng = random.Random(0)
    for text in ["a" * 5000, "".join(rng.choices("abcdeé", k=4000)), "word, and " * 250_000]:
        ids, exact = L.Encoder(MERGES).encode(text)
    assert exact and ids.tolist() == REFERENCE.encode_ordinary(text)
    assert len(list(L.text_pieces("word and " * 250_000))) > 1


@settings(max_examples=100, deadline=None)
@given(st.dictionaries(st.binary(max_size=6), st.lists(st.integers(0, 50_000), min_size=1, max_size=4), max_size=60), st.lists(st.binary(max_size=6)))
def test_lexicon_finds_just_its_words(entries, others):
    lexicon = L.Lexicon(L.compile_lexicon(entries))
    for word in [*entries, *others]:
        found = lexicon.find(word)
        assert (None if found is None else np.frombuffer(found, "<i4").tolist()) == entries.get(word)


def test_lexicon_is_minimal():
    words = {p + b"ing" + s: [1] for p in (b"walk", b"talk", b"sing") for s in (b"", b"s", b"ly")}
    distinct = {frozenset(w[len(p) :] for w in words if w.startswith(p)) for w in words for p in (w[:i] for i in range(len(w) + 1))}
    assert L.Lexicon(L.compile_lexicon(words)).states == len(distinct)


@pytest.mark.parametrize("size", [0, 50, L.LEXICON_WORDS])
def test_documents(spark, tiny, size):
    docs = spark.read.parquet(f"{tiny}/documents.parquet")
    out = L.encode(docs.select("doc_id", "text"), L.build_lexicon(docs, words=size))
    for r in out.collect():
        assert r.decodes and r.n_tokens == len(r.ids) and r.ids == REFERENCE.encode_ordinary(r.text)


@settings(max_examples=300, deadline=None)
@given(st.text(alphabet=st.sampled_from("aZ\u00e9\u00df\u024f\u00d7\u00b2\u2167\u0661\u4e2d\u0301 \n\t\u00a0\u2003\x1c_'sd09-!\U0001f600"), max_size=30))
def test_both_patterns_split_alike(text):
    assert L.splitter()(text) == regex.findall(L.PATTERN, text)


def test_a_word_without_tokens_marks_its_own_texts_only():
    encoder = L.Encoder(L.Merges({bytes([b]): b for b in range(256) if b != ord("q")}))
    assert [encoder.encode(t)[1] for t in ("plain", "a qq b", "plain again", "qq", "")] == [True, False, True, False, True]


def test_edge_rows(spark):
    rows = [(1, None, "x"), (2, "", "x"), (3, "<|endoftext|> \U0001f600\n\n", "x"), (3, "<|endoftext|> \U0001f600\n\n", "x"), (None, " \t ", None), (4, "long words " * 200_000, "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, IDS string")
    out = L.encode(docs, L.build_lexicon(docs))
    assert out.columns == ["doc_id", "text", "ids", "n_tokens", "decodes"]
    for r in out.collect():
        assert r.decodes and r.ids == (None if r.text is None else REFERENCE.encode_ordinary(r.text))
    empty = docs.limit(0)
    assert L.encode(empty, L.build_lexicon(empty)).count() == 0
