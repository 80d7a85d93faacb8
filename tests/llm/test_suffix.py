import random

import numpy as np
import pytest

from tilejoin.llm import suffix


def brute(texts, least):
    symbols, end = [], []
    for t in texts:
        end += [len(symbols) + len(t)] * len(t)
        symbols += t
    n = len(symbols)
    pairs = {}
    for i in range(n):
        for j in range(i + 1, n):
            k = 0
            while i + k < end[i] and j + k < end[j] and symbols[i + k] == symbols[j + k]:
                k += 1
            if k >= least:
                pairs[i, j] = k
    return np.array(symbols), np.array(end), pairs


@pytest.mark.parametrize("seed", range(120))
def test_against_all_pairs(seed):
    rng = random.Random(seed)
    texts = [[rng.randrange(rng.choice([1, 2, 4])) for _ in range(rng.randrange(1, 25))] for _ in range(rng.randrange(1, 4))]
    least = rng.choice([1, 2, 3, 4, 5, 7, 8])
    x, end, pairs = brute(texts, least)
    found = suffix.tied_suffixes(x, x.astype(np.int64), end, least)
    order = found.start.tolist()
    assert set(order) == {i for p in pairs for i in p}
    group = suffix.groups_of(found)
    for (i, j), k in pairs.items():
        a, b = sorted((order.index(i), order.index(j)))
        assert group[a] == group[b] and found.lcp[a + 1 : b + 1].min() == k
    cover = np.zeros(len(x), bool)
    for (i, j), k in pairs.items():
        cover[i : i + k] = cover[j : j + k] = True
    assert (suffix.covered(found, len(x)) == cover).all()
    starts = {0, *np.cumsum([len(t) for t in texts]).tolist()}
    left = np.array([-1 - i if i in starts else x[i - 1] for i in range(len(x))])
    occurrences = {}
    for (i, j), k in pairs.items():
        for size in range(least, k + 1):
            occurrences.setdefault(tuple(x[i : i + size]), set()).update((i, j))
    want = set()
    for body, at in occurrences.items():
        after = {x[i + len(body)] if i + len(body) < end[i] else -1 - i for i in at}
        if len({left[i] for i in at}) > 1 and len(after) > 1:
            want.add((len(body), tuple(sorted(at))))
    assert {(k, tuple(sorted(o.tolist()))) for k, o in suffix.maximal_repeats(found, left)} == want
