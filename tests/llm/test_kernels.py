import re

import numpy as np
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st

from tracemart.llm import kernels as K

texts = st.lists(st.one_of(st.none(), st.text(alphabet="abÉé ñ\n.-3Zß", max_size=30)), max_size=12)


def latin(t: str) -> str:
    return "".join(c.lower() if ord(c) < 0x100 and c.isalpha() else c for c in t)


@settings(max_examples=150, deadline=None)
@given(texts)
def test_words_are_those_of_a_regular_expression(rows):
    data, off = K.text_buffers(pa.array(rows, pa.string()))
    low = K.fold_case(data)
    starts, ends, ptr = K.word_bounds(low, off)
    raw = low.tobytes()
    for i, t in enumerate(rows):
        got = [raw[a:b].decode() for a, b in zip(starts[ptr[i] : ptr[i + 1]], ends[ptr[i] : ptr[i + 1]])]
        assert got == re.findall(r"[^\W_]+", latin(t or ""))
    h = K.run_hashes(low, starts, ends)
    seen = {}
    for x, a, b in zip(h.tolist(), starts, ends):
        assert seen.setdefault(raw[a:b], x) == x
    assert len(set(seen.values())) == len(seen)


def test_hashes_do_not_depend_on_the_place():
    word = b"abcdef"
    big = np.frombuffer((b"x " * 700_000) + word, np.uint8)
    s, e, _ = K.word_bounds(big, np.array([0, len(big)]))
    small = np.frombuffer(word, np.uint8)
    assert K.run_hashes(big, s, e)[-1] == K.run_hashes(small, np.array([0]), np.array([6]))[0]


@given(st.lists(st.integers(0, 9), min_size=1, max_size=40), st.integers(1, 12))
def test_sliding_min(x, w):
    if w <= len(x):
        assert K.sliding_min(np.array(x), w).tolist() == [min(x[i : i + w]) for i in range(len(x) - w + 1)]


def test_sliced_and_null_columns():
    a = pa.array(["one", None, "three", "four"]).slice(1, 2)
    data, off = K.text_buffers(a)
    assert data.tobytes() == b"three" and off.tolist() == [0, 0, 5]
