"""Words and hashes against plain Python."""

import re

import numpy as np
import pyarrow as pa
from hypothesis import given, settings
from hypothesis import strategies as st

from rankstore.llm.kernels import CHUNK_BYTES, Member, Words, distinct, gram_hash, pieces

ALPHABET = "abzABZ019 éÉßñÑüÜ÷×\n.,-_'’“”…《中文 !|"


def plain(text: str) -> list[str]:
    cut = re.compile(r"[\x00-\x2f\x3a-\x40\x5b-\x60\x7b-\x7f\x80-\xa9\xab-\xb4\xb6-\xb9\xbb-\xbf -ⁿ　-〿]+")
    low = "".join(c.lower() if c < "\x80" or "\xc0" <= c <= "\xde" and c != "\xd7" else c for c in text)
    return [w for w in cut.split(low) if w]


@settings(max_examples=150, deadline=None)
@given(st.lists(st.text(ALPHABET, max_size=60), max_size=8))
def test_words(texts):
    w = Words(pa.array(texts, pa.string()))
    got = [[w.text(i) for i in range(w.first[d], w.first[d + 1])] for d in range(len(texts))]
    assert got == [plain(t) for t in texts]
    names = {}
    for d, ws in enumerate(got):
        for k, x in enumerate(ws):
            h = int(w.h[w.first[d] + k])
            assert names.setdefault(x, h) == h
    assert len(set(names.values())) == len(names)
    for n in (1, 2, 3):
        g, at = w.grams(n)
        assert len(g) == sum(max(0, len(x) - n + 1) for x in got)


def test_long_words_differ_in_any_byte():
    base = "x" * 37
    w = Words(pa.array([base, *(base[:i] + "y" + base[i + 1 :] for i in range(37)), base + "x"]))
    assert len(set(w.h.tolist())) == 39


def test_slices_and_pieces():
    t = pa.array(["aa bb", "", "cc", "dd ee ff"], pa.string())
    assert Words(t.slice(1, 3)).h.tolist() == Words(t).h.tolist()[2:]
    b = pa.RecordBatch.from_arrays([pa.array(range(4)), t], ["doc_id", "text"])
    assert [p.num_rows for p in pieces(b, limit=4)] == [1, 2, 1] or sum(p.num_rows for p in pieces(b, limit=4)) == 4
    huge = pa.RecordBatch.from_arrays([pa.array([1, 2]), pa.array(["z" * (CHUNK_BYTES + 5), "a"])], ["doc_id", "text"])
    assert [p.num_rows for p in pieces(huge)] == [1, 1]


def test_gram_hash_and_members():
    h = np.arange(100, dtype=np.uint64) % 7
    for n in (1, 3, 8, 9, 16, 20, 50):
        g = gram_hash(h, n)
        assert len(g) == 100 - n + 1 and all((g[i] == g[j]) == (i % 7 == j % 7) for i in range(0, len(g), 5) for j in range(0, len(g), 3))
    m = Member(np.array([5, 9, 5], np.uint64))
    at, pos = m.find(np.array([9, 1, 5], np.uint64))
    assert at.tolist() == [0, 2] and pos.tolist() == [1, 0]
    assert len(Member(np.zeros(0, np.uint64)).find(h)[0]) == 0
    d, g, n = distinct(np.array([0, 0, 1, 1, 1]), np.array([3, 3, 2, 2, 9]), counts=True)
    assert d.tolist() == [0, 1, 1] and g.tolist() == [3, 2, 9] and n.tolist() == [2, 2, 1]
