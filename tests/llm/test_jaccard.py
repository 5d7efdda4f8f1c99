import random
import re

import pytest

from tests.compare import assert_same
from tests.llm import odd
from weavesample.llm import common, jaccard

WORD = re.compile(r"[^\x20\x09-\x0D]+")
FOLD = str.maketrans("ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")


def shingles(text):
    w = WORD.findall((text or "").translate(FOLD))
    return {tuple(w[i : i + 5]) for i in range(len(w) - 4)} if len(w) >= 5 else {tuple(w)} if w else set()


def expected(rows):
    root = {d: d for d, _ in rows if d is not None}

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    sets = [(d, shingles(t)) for d, t in rows]
    real = [(d, s) for d, s in sets if s and d is not None]
    for i, (a, s) in enumerate(real):
        for b, t in real[:i]:
            if 3 * max(len(s), len(t)) <= 4 * min(len(s), len(t)) and 100 * (k := len(s & t)) >= 75 * (len(s) + len(t) - k):
                x, y = sorted((find(a), find(b)))
                root[y] = x
    return sorted((str(d), len(s), find(d) if d is not None else None) for d, s in sets)


def run(spark, rows, **limits):
    got = jaccard.joined(spark.createDataFrame(rows, "doc_id long, text string"), **limits).collect()
    return sorted((str(r.doc_id), r.n_shingles, r.component_id) for r in got)


def test_odd_documents(spark):
    rows = [(d, t) for d, t, *_ in odd.ROWS]
    assert run(spark, rows) == expected(rows)
    assert jaccard.joined(odd.clashing(spark)).count() == len(rows)
    assert jaccard.joined(odd.empty(spark)).count() == 0


def copies(seed, groups, size, rate):
    rnd = random.Random(seed)
    line = [f"common{i}" for i in range(12)]
    rows = []
    for g in range(groups):
        base = [f"g{g}w{rnd.randrange(500)}" for _ in range(rnd.randrange(1, size))]
        for _ in range(rnd.choice([1, 2, 3, 12, 30])):
            w = [x if rnd.random() > rate else f"n{rnd.random()}" for x in base]
            if rnd.random() < 0.5:
                w[rnd.randrange(len(w)) : 0] = line
            rows.append((len(rows) * 7 % 1_000, " ".join(w)))
    return rows


@pytest.mark.parametrize("seed,size,rate,limits", [
    (1, 8, 0.1, {}), (2, 40, 0.02, {}), (3, 200, 0.02, {}), (4, 200, 0.025, {"few": 1, "many": 2, "block": 5}), (5, 60, 0.03, {"few": 2, "many": 3, "block": 4}), (6, 12, 0.05, {"few": 1, "many": 2, "block": 3}),
])
def test_against_brute_force(spark, seed, size, rate, limits):
    rows = copies(seed, 25, size, rate)
    assert run(spark, rows, **limits) == expected(rows)


def test_bands_hold_all_partners():
    low = jaccard.LOW[:40].tolist()
    for n in range(1, 3_000):
        most = 4 * n // 3
        band = sum(x <= n for x in low) - 1
        assert sum(x <= most for x in low) - 1 <= band + 1


@pytest.mark.parametrize("share", [0.0, 0.3, 1.0])
def test_every_allocation_is_exact(share):
    """Two sets that link have a signature in common, whatever part of the segments has neighbourhoods."""
    import numpy as np

    from weavesample.llm import tokens

    rnd = random.Random(5)
    deletion = ((jaccard.FAR + 1) // 2 * share).astype(int)
    deletion[jaccard.FAR > 200] = 0
    for _ in range(400):
        n = rnd.randrange(1, 120)
        a = set(rnd.sample(range(10_000), n))
        b = set(a)
        for _ in range(rnd.randrange(0, n // 4 + 2)):
            b.symmetric_difference_update({rnd.choice([*a, rnd.randrange(10_000)])})
        if not b or 100 * len(a & b) < 75 * len(a | b) or a == b:
            continue
        found = []
        for x in (a, b):
            grams = np.sort(tokens.mix(np.array(sorted(x), np.uint64) + np.uint64(1)))
            _, sig, _ = jaccard.signatures(np.zeros(len(grams), np.int64), grams, 1, np.sort(grams[:2]), deletion)
            found.append(set(sig.tolist()))
        assert found[0] & found[1], (a, b)


def test_allocation_by_cost():
    """Neighbourhoods file more signatures and pay where strangers would share many: in small sets of frequent shingles."""
    import numpy as np

    from weavesample.llm import tokens

    def chosen(kinds, size):
        rnd = random.Random(3)
        sets = [sorted({int(tokens.mix(np.array([rnd.randrange(kinds)], np.uint64))[0]) for _ in range(size)}) for _ in range(400)]
        row = np.repeat(np.arange(400), [len(x) for x in sets])
        trials = jaccard.trial(row, np.array([g for x in sets for g in x], np.uint64), 400)
        out = jaccard.allocation(trials)
        for band, near, filed, shared in trials:
            cost = lambda f, s: f * jaccard.SIGNATURE_BYTES + s * jaccard.PAIR_BYTES
            assert cost(filed, shared) >= min(cost(f, s) for b, d, f, s in trials if b == band and d == out[band])
        return out

    assert chosen(1_000_000, 5).sum() == 0 and chosen(20, 5)[jaccard.LOW.searchsorted(5, "right") - 1] == 1
    assert jaccard.allocation([]).sum() == 0


@pytest.mark.parametrize("share", [0.5, 1.0])
def test_neighbourhoods_against_brute_force(spark, share):
    deletion = ((jaccard.FAR + 1) // 2 * share).astype(int)
    deletion[jaccard.FAR > 200] = 0
    rows = copies(11, 25, 60, 0.03)
    assert run(spark, rows, deletion=deletion) == expected(rows)


def test_components(spark):
    rnd = random.Random(1)
    edges = [(rnd.randrange(300), rnd.randrange(300)) for _ in range(200)] + [(1_000 + i, 1_001 + i) for i in range(60)]
    root = {}

    def find(x):
        root.setdefault(x, x)
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        if a != b:
            x, y = sorted((find(a), find(b)))
            root[y] = x
    got = {r.node: r.component for r in common.components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {x: find(x) for x in root}
    assert common.components(spark.createDataFrame([], "a long, b long")).count() == 0


def test_query(spark, sf_dir):
    assert_same(jaccard.query(spark, sf_dir), jaccard.ORACLE, sf_dir)
