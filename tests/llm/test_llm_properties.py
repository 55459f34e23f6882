from collections import defaultdict

from hypothesis import given, settings
from hypothesis import strategies as st

from slabwave.llm import suffix_dedup, warc
from slabwave.llm.simhash import fingerprint


@given(st.lists(st.lists(st.integers(0, 20), max_size=15), max_size=9))
def test_merge(runs):
    tagged = [sorted((v, k, n) for n, v in enumerate(r)) for k, r in enumerate(runs)]
    got = list(warc.loser_tree_merge(tagged, lambda x: x[0]))
    assert [x[0] for x in got] == sorted(v for r in runs for v in r)
    by = defaultdict(list)
    for x in got:
        by[x[1]].append(x)
    assert all(by[k] == r for k, r in enumerate(tagged))


@settings(deadline=None)
@given(st.lists(st.text("ab ", min_size=0, max_size=90), min_size=1, max_size=6), st.integers(40, 50))
def test_repeated_starts(contexts, window):
    """The suffix array's answer for a few contexts, starts in order."""
    import numpy as np

    contexts = [c.encode() for c in contexts if len(c) >= window]
    if not contexts:
        return
    counts = np.array([len(c) - window + 1 for c in contexts])
    key, lo = np.arange(len(contexts)), np.zeros(len(contexts), np.int64)
    got = {tuple(x) for x in suffix_dedup.repeated_starts(contexts, counts, key, lo, window).tolist()}
    seen, want = set(), set()
    for k, c in enumerate(contexts):
        for s in range(len(c) - window + 1):
            if c[s : s + window] in seen:
                want.add((k, s))
            seen.add(c[s : s + window])
    assert got == want


@given(st.text(max_size=60))
def test_fingerprints_ignore_case_and_white_space(text):
    assert fingerprint(text.replace("a", "A")) == fingerprint(text.replace("A", "a"))
    assert fingerprint(text + "  ") == fingerprint("\n" + text)
