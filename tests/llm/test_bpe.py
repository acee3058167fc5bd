import hashlib
import random

import numpy as np
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from tagatlas.llm import bpe
from tagatlas.llm.queries import tokenizer_path


@pytest.fixture(scope="module")
def both():
    return bpe.codec(tokenizer_path()), Tokenizer.from_file(tokenizer_path())


SIGNS = st.text(st.sampled_from("abcdefgABC '’.,!?ßéÉÀİΣς½²12\t\n\x0b\x1c\x85\xa0 文字😀́<|>&@#‍\x00"), max_size=60)
WORDS = st.lists(st.sampled_from(["the", "Zuständigkeit", "aaaaaaaa", "antidisestablishmentarianism", "it's", "WE'LL", "<|endoftext|>", "...", "x1y2"]), max_size=12).map(" ".join)


@settings(max_examples=400, deadline=None)
@given(st.one_of(SIGNS, WORDS, st.text(max_size=40)))
def test_ids_and_text_are_the_librarys(both, text):
    own, lib = both
    want = lib.encode(text, add_special_tokens=False).ids
    assert own.encode(text).tolist() == want
    assert own.decode(own.encode(text)) == lib.decode(want, skip_special_tokens=False)


def test_long_pieces_take_linear_work(both):
    own, lib = both
    rng = random.Random(1)
    text = "".join(rng.choice("abcd") for _ in range(60_000)) + " " + "a" * 20_000
    assert own.encode(text).tolist() == lib.encode(text, add_special_tokens=False).ids


def test_pairs_that_a_merge_would_cross(both):
    own, lib = both
    for word in ("abcabcab", "ththeth", "ininging", "aaaa", "lolololo"):
        ids = lib.encode(word, add_special_tokens=False).ids
        assert all(own.compatible(a, b) for a, b in zip(ids, ids[1:], strict=False))
    t, h = own.ids["t"], own.ids["h"]
    assert not own.compatible(t, h)


def test_ids_outside_the_vocabulary(both):
    with pytest.raises(ValueError):
        both[0].decode(np.array([10**6]))
    assert both[0].decode(np.array([], np.uint32)) == ""


def test_text_comes_back(both):
    assert both[0].text_of(both[0].encode("Grüße an die Welt, 12!")) == "grüße an die welt , 1 2 !"


def test_table(edge, empty, both):
    _, lib = both
    got = bpe.encoded(edge, tokenizer_path()).collect()
    assert len(got) == 10 and got[0].asDict().keys() == {"doc_id", "source", "slot", "score", "spans", "n_tokens", "ids", "decoded"}
    assert all(r.n_tokens == len(r.ids) for r in got)
    assert {r.doc_id: (r.n_tokens, r.decoded) for r in got if r.doc_id in (1, 2)} == {1: (0, ""), 2: (0, "")}
    digests = {r.doc_id: r for r in bpe.encoded(edge, tokenizer_path(), digests=True).collect()}
    ids = lib.encode("ünï ço∂é 😀 \x00 end", add_special_tokens=False).ids
    assert digests[7].ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
    assert bpe.encoded(empty, tokenizer_path()).count() == 0
