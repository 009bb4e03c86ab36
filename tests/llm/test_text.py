import re

import numpy as np
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st

from rulegrove.llm.exchange import cut_bits, leading, packed, unpacked
from rulegrove.llm.text import ALNUM, NOT_SPACE, Words, buffers, cuts

TEXTS = st.lists(st.text(alphabet="aAbé1 .\n\tñ漢", max_size=40), max_size=6)
LOWER = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
PATTERNS = ((NOT_SPACE, r"[^\x20\x09-\x0D]+"), (ALNUM, r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"))


@settings(max_examples=60, deadline=None)
@given(TEXTS)
def test_words_equal_the_pattern(texts):
    for kind, pattern in PATTERNS:
        w = Words(*buffers(pa.array(texts, pa.string())), kind, True)
        expected = [(d, m) for d, t in enumerate(texts) for m in re.findall(pattern, t.translate(LOWER))]
        assert [(int(d), w.bytes_of(i, i + 1).decode()) for i, d in enumerate(w.doc)] == expected
        hashes = {}
        for (_, word), h in zip(expected, w.hashes.tolist(), strict=True):
            assert hashes.setdefault(word, h) == h
        assert len(set(hashes.values())) == len(hashes)
        for n in (1, 2, 3):
            at, grams = w.grams(n)
            runs = {}
            for i, g in zip(at.tolist(), grams.tolist(), strict=True):
                assert runs.setdefault(w.bytes_of(i, i + n), g) == g
            assert len(at) == sum(max(0, int(c) - n + 1) for c in w.counts)


def test_hash_does_not_depend_on_the_batch():
    long = "x" * 200_000
    a = Words(*buffers(pa.array(["one two", long])), NOT_SPACE, True).hashes
    b = Words(*buffers(pa.array(["", long + " two", "one"])), NOT_SPACE, True).hashes
    assert a[0] == b[2] and a[1] == b[1] and a[2] == b[0]


@settings(max_examples=50, deadline=None)
@given(st.lists(st.integers(0, 2**64 - 1), max_size=30), st.lists(st.integers(-5, 600), max_size=30), st.lists(st.integers(0, 2**40), max_size=30))
def test_packing_round_trip(a, b, c):
    arrays = [np.sort(np.array(a, np.uint64)), np.array(b, np.int64), np.array(c, np.int64)]
    assert [x.tolist() for x in unpacked(packed(arrays))] == [x.tolist() for x in arrays]


def test_cuts_cover_all_rows():
    assert cuts(np.array([0, 5, 5, 30, 31]), 10) == [0, 2, 3, 4]
    assert cuts(np.array([0]), 10) == [0]


def test_packed_leading_bits():
    draw = np.random.default_rng(5)
    for n, bits in ((2, 8), (300, 12), (5000, 33), (20000, 56)):
        x = leading(np.sort(draw.integers(1 << 40, 1 << 64, n, np.uint64)), bits)
        flags = draw.integers(0, 2, n)
        data = packed([x, flags, np.zeros(1, np.uint64)])
        got = unpacked(data)
        assert got[0].dtype == np.uint64 and (got[0] == x).all() and (got[1] == flags).all() and got[2].tolist() == [0]
    x = leading(np.sort(draw.integers(0, 1 << 64, 1 << 14, np.uint64)), 27)
    assert len(packed([x])) < 2.1 * len(x)  # 13 bits a gap, and two of its unary rest


def test_low_bits_of_keys_take_no_whole_key():
    draw = np.random.default_rng(6)
    for n, width in ((0, 31), (1, 8), (999, 26), (1000, 34), (1000, 56)):
        x = draw.integers(0, 1 << width, n, np.uint64)
        data = packed([np.arange(n)]) + cut_bits(x, width)
        assert [a.tolist() for a in unpacked(data)] == [list(range(n)), x.tolist()]
        assert len(cut_bits(x, width)) <= 22 + -(-n * width // 8)
