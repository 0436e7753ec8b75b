import hashlib
import random

import numpy as np
from tessera import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from tessera.llm.bpe import TreeBpe, bpe_encode

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
LIBRARY = Tokenizer.from_file(PATH)
LIBRARY.no_truncation()
LIBRARY.no_padding()
SPEC = open(PATH, encoding="utf-8").read()
SMALL = TreeBpe(SPEC, leaf_chars=16)
LARGE = TreeBpe(SPEC)


def library(text):
    return LIBRARY.encode(text, add_special_tokens=False).ids


@settings(max_examples=300, deadline=None)
@given(st.text(st.sampled_from("ab 'st\n\t  .é1<|>endofxé漢"), max_size=300))
def test_joined_pieces_equal_the_library(text):
    assert SMALL.encode(text).tolist() == library(text)


@settings(max_examples=150, deadline=None)
@given(st.text(max_size=200))
def test_any_unicode(text):
    assert SMALL.encode(text).tolist() == library(text)
    assert SMALL.decode(SMALL.encode(text)) == LIBRARY.decode(library(text), skip_special_tokens=False)


@pytest.mark.parametrize("alphabet", ["ab", "abcdefghijklmnopqrstuvwxyz", "0123456789", " ", " \n", "!?", "é", "漢字", "a1", "'s"])
def test_long_text_without_splits(alphabet):
    rng = random.Random(alphabet)
    text = "".join(rng.choice(alphabet) for _ in range(20_000))
    assert LARGE.encode(text).tolist() == library(text)
    assert LARGE.encode("x" + text + "<|endoftext|>" + text).tolist() == library("x" + text + "<|endoftext|>" + text)


def test_special_token_on_a_seam():
    for pad in range(2, 20):
        text = "a" * pad + "<|endoftext|>" + " b" * 20
        assert SMALL.encode(text).tolist() == library(text)


def test_rows(spark):
    rows = [(1, "Hello  world"), (2, None), (3, ""), (4, "word " * 5000), (4, "word " * 5000), (None, "x")]
    docs = spark.createDataFrame([(i, t, 7, "clash") for i, t in rows], "doc_id bigint, text string, n_tokens int, ids_sha256 string")
    got = sorted(((r.doc_id or 0, r.n_tokens, r.ids_sha256, r.decoded) for r in bpe_encode(docs, PATH).collect()))
    want = sorted((i or 0, len(library(t or "")), hashlib.sha256(np.array(library(t or ""), "<u4").tobytes()).hexdigest(), t or "") for i, t in rows)
    assert got == want
    assert bpe_encode(docs.limit(0), PATH).count() == 0


@settings(max_examples=200, deadline=None)
@given(st.text(st.sampled_from("abcdeé漢'"), min_size=1, max_size=60))
def test_merges_of_bytes(text):
    """Text without a split is one piece, and its merges are the library's."""
    if all(c.isalpha() for c in text):
        assert SMALL.merged(text.encode()) == library(text)


@pytest.mark.parametrize("kind", ["words", "run", "special", "mixed"])
def test_pieces_of_long_texts_are_joined_exactly(spark, kind):
    rng = random.Random(kind)
    word = lambda: "".join(rng.choice("abcdefghijé") for _ in range(rng.randrange(1, 9)))
    text = {
        "words": lambda: " ".join(word() for _ in range(9000)),
        "run": lambda: "".join(rng.choice("abcdefgh") for _ in range(40_000)),
        "special": lambda: "".join(rng.choice(["<|endoftext|>", "<|", "a", " b"]) for _ in range(9000)),
        "mixed": lambda: "".join(rng.choice([word() * 300, " \n\n  ", "漢" * 700, "12345", "'s", "é!?", "\x85"]) for _ in range(200)),
    }[kind]()
    rows = [(f"d{i}", t) for i, t in enumerate([text, text[::-1], text, text + "x", "short", None])] + [("d0", text)]
    docs = spark.createDataFrame(rows, "doc_id string, text string").selectExpr("*", "1 as key", "2 as salt", "'x' as ids")
    got = sorted((r.doc_id, r.ids, r.decoded, r.n_tokens) for r in bpe_encode(docs, PATH, leaf_chars=256, piece_chars=3000).collect())
    assert got == sorted((i, library(t or ""), LIBRARY.decode(library(t or ""), skip_special_tokens=False), len(library(t or ""))) for i, t in rows)


def test_one_very_long_text(spark):
    """Twenty megabytes, encoded by many tasks."""
    text = " ".join(f"word{k * k % 9973} and{k % 7}" for k in range(1_300_000))
    docs = spark.createDataFrame([(1, text)], "doc_id bigint, text string")
    row = bpe_encode(docs, PATH, keep_ids=False).first()
    want = library(text)
    assert row.n_tokens == len(want) and row.ids_sha256 == hashlib.sha256(np.array(want, "<u4").tobytes()).hexdigest()


def test_many_special_tokens():
    text = "<|endoftext|>a" * 40_000
    assert LARGE.encode(text).tolist() == library(text)


def test_ids_of_any_type(spark):
    docs = spark.sql("select cast(1.5 as decimal(5,2)) as doc_id, 'a b' as text union all select null, 'c'")
    assert sorted(str(r.doc_id) for r in bpe_encode(docs, PATH).collect()) == ["1.50", "None"]
