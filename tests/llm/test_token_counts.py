import numpy as np
from chronorank import _tokenizer_assets
import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from tokenizers import Tokenizer

from chronorank.llm import token_counts as tc

PATH = _tokenizer_assets.path("byte_bpe_50k.json")
TOK = Tokenizer.from_file(PATH)
MODEL = tc.PrefixCounter(PATH)


def count(text):
    return len(TOK.encode(text, add_special_tokens=False).ids)


@settings(max_examples=250, deadline=None)
@given(
    st.one_of(
        st.text(alphabet=st.sampled_from(" \n\tab'relvs1!<|é世"), max_size=30),
        st.text(max_size=20),
        st.lists(st.sampled_from(["<|endoftext|>", "<|endo", "ftext|>", "'re", "'ll", "don't", "  ", "\n\n", "!?", " the", "The", "12"]), max_size=9).map("".join),
    )
)
def test_every_prefix(text):
    assert MODEL.prefixes(text).tolist() == [count(text[:i]) for i in range(len(text) + 1)]


def test_documents(docs):
    got = {r.doc_id: r for r in tc.prefix_counts(docs, PATH, 1024, store=True).collect()}
    for r in docs.collect():
        g, n = got[r.doc_id], count(r.text)
        assert (g.n_bytes, g.n_tokens, g.over_limit) == (len(r.text.encode()), n, n > 1024)
        assert tc.tokens_at(g.prefixes, len(r.text)) == n and tc.within(g.prefixes, 1024) == g.cut_chars
        assert count(r.text[: g.cut_chars]) <= 1024


def test_odd_rows(odd, nothing):
    got = tc.prefix_counts(odd, PATH, 1024).collect()
    want = [(r.doc_id, len((r.text or "").encode()), count(r.text or "")) for r in odd.collect()]
    assert sorted(((r.doc_id, r.n_bytes, r.n_tokens) for r in got), key=str) == sorted(want, key=str)
    assert tc.prefix_counts(nothing, PATH, 1024).collect() == []


@pytest.mark.parametrize("c", [0x558, 0x58B, 0x2C2F, 0x10940, 0x1F600, 0x3042, 0x85, 0xA0, 0x2028])
def test_code_points_of_any_age(c):
    text = f"a{chr(c)}b 1{chr(c)}2 !{chr(c)}! x"
    assert MODEL.prefixes(text).tolist() == [count(text[:i]) for i in range(len(text) + 1)]


def test_long_piece():
    text = "ab" * 3000
    assert MODEL.prefixes(text)[-1] == count(text) and np.all(np.diff(MODEL.prefixes(text)) <= 1)
