import random

import numpy as np
from hypothesis import given, settings
from hypothesis import strategies as st

from worldjoin.llm.runindex import RunLengthIndex, match_owners, suffix_order

texts = st.lists(st.text("ab", max_size=14).map(str.encode), min_size=1, max_size=8)


@settings(max_examples=80, deadline=None)
@given(texts)
def test_suffix_order(strings):
    text = b"".join(s + b"\xff" for s in strings)
    stop = lambda i: text.index(b"\xff", i)
    want = sorted(range(len(text)), key=lambda i: (text[i : stop(i) + 1], i))
    assert suffix_order(np.frombuffer(text, np.uint8)).tolist() == want


@settings(max_examples=80, deadline=None)
@given(texts, st.lists(st.text("abc", max_size=12).map(str.encode), min_size=1, max_size=4))
def test_matching_statistics(strings, patterns):
    index = RunLengthIndex(strings)
    length, row = index.matching_statistics(patterns)
    at = 0
    for p in patterns:
        for i in range(len(p)):
            want = max(n for n in range(len(p) - i + 1) if any(p[i : i + n] in s for s in strings))
            assert length[at] == want
            if want:
                where = index._order[row[at]]
                assert index.text[where : where + want].tobytes() == p[i : i + want]
            at += 1


@settings(max_examples=60, deadline=None)
@given(st.lists(st.text("ab", max_size=30).map(str.encode), min_size=1, max_size=8), st.sampled_from([1, 3, 9]))
def test_owners(strings, depth):
    owner = np.arange(len(strings))[::-1].copy()
    for s, got in zip(strings, match_owners(strings, owner, depth)):
        want = [min(int(owner[j]) for j, t in enumerate(strings) if s[i : i + depth] in t) for i in range(len(s) - depth + 1)]
        assert got.tolist() == want


def test_repeats_make_few_runs():
    rng = random.Random(2)
    base = bytes(rng.randrange(97, 101) for _ in range(400))
    assert RunLengthIndex([base] * 50).runs < 1000
