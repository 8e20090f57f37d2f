"""Word kernels against plain Python."""

import random
import re

import numpy as np
import pyarrow as pa
from hypothesis import given, settings, strategies as st

from copartite.llm import chunks as C, words as W

TEXTS = st.lists(st.one_of(st.none(), st.text(st.sampled_from("ab é\t\n\x0b\x85 .A1z　"), max_size=30)), max_size=8)


@settings(max_examples=200, deadline=None)
@given(TEXTS)
def test_words_of_spaces_and_letters(texts):
    w = W.Words(pa.array(texts, pa.string()))
    expected = [re.findall(r"[^\x20\x09-\x0D]+", t or "") for t in texts]
    assert [bytes(w.data[s:e]).decode() for s, e in zip(w.starts, w.ends, strict=True)] == [x for t in expected for x in t]
    assert w.counts.tolist() == [len(t) for t in expected]
    folded = W.Words(pa.array(texts, pa.string()), W.ALNUM, lower=True)
    lower = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    flat = [x for t in texts for x in re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", (t or "").translate(lower))]
    assert len(folded) == len(flat)
    seen = {}
    assert all(seen.setdefault(x, h) == h for x, h in zip(flat, folded.hash.tolist(), strict=True)) and len(set(seen.values())) == len(seen)


def test_grams_and_long_words():
    draw = random.Random(1)
    words = [draw.choice(["a", "b", "cc", "x" * 300_000]) for _ in range(60)]
    w = W.Words(pa.array([" ".join(words)]))
    for n in (1, 2, 5, 25, 50):
        g = W.grams(w.hash, n)
        seen = {}
        assert all(seen.setdefault(tuple(words[i : i + n]), h) == h for i, h in enumerate(g.tolist()))
        assert len(set(seen.values())) == len(seen) and len(g) == 61 - n
    assert len(W.grams(w.hash, 61)) == 0


@settings(max_examples=100, deadline=None)
@given(st.lists(st.integers(0, 2**64 - 1), max_size=50))
def test_packing(values):
    a = np.array(values, np.uint64)
    assert C.expand(C.squeeze(a)).tolist() == values
    assert C.expand_sorted(C.squeeze_sorted(np.sort(a))).tolist() == sorted(values)
    mask = a % np.uint64(2) == 0
    assert C.unbits(C.bits(mask), len(mask)).tolist() == mask.tolist()
