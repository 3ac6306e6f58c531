import random
from collections import Counter

import numpy as np
import pytest

from corespan.llm import overlap as O

SCHEMA = "doc_id bigint, text string, n int, comp bigint"


def shingles(text, width):
    low = "".join(c.lower() if "A" <= c <= "Z" else c for c in text or "")
    w = low.encode().split()
    return frozenset(tuple(w[i : i + width]) for i in range(max(1, len(w) - width + 1))) if w else frozenset()


def brute(rows, width, percent):
    sets = [shingles(t, width) for _, t in rows]
    lists = {}
    for i, s in enumerate(sets):
        for x in s:
            lists.setdefault(x, []).append(i)
    parent = list(range(len(rows)))

    def root(i):
        while parent[i] != i:
            parent[i] = parent[parent[i]]
            i = parent[i]
        return i

    for i, s in enumerate(sets):
        shared = Counter(j for x in s for j in lists[x] if j < i)
        for j, both in shared.items():
            if 100 * both >= percent * (len(s) + len(sets[j]) - both):
                parent[root(i)] = root(j)
    least = {}
    for i, (k, _) in enumerate(rows):
        if k is not None:
            least[root(i)] = min(k, least.get(root(i), k))
    return sorted(str((k, len(s), least.get(root(i)))) for i, ((k, _), s) in enumerate(zip(rows, sets)))


def cases(seed, n=250):
    rng = random.Random(seed)
    vocab = [f"w{i}" for i in range(400)]
    prose = lambda k: [rng.choice(vocab) for _ in range(k)]
    passage = prose(30)
    bases = [prose(rng.randint(3, 120)) for _ in range(25)]
    rows = [(1, None), (2, ""), (3, " \n"), (4, "one Two"), (5, "One two"), (6, "x" * 3000), (None, "one two"), (None, None), (7, "a b c d e f g"), (7, "z y x w v u t")]
    for i in range(10, n):
        words = list(rng.choice(bases)) if rng.random() < 0.8 else prose(rng.randint(1, 80))
        for _ in range(rng.choice([0, 0, 1, 1, 2, 3])):
            at = rng.randrange(len(words))
            words[at : at + rng.choice([0, 1])] = [rng.choice(vocab)]
        if rng.random() < 0.2:
            words += passage
        rows.append((i, " ".join(words)))
    return rows


@pytest.mark.parametrize(("seed", "block"), [(1, 1024), (2, 7)])
def test_against_brute_force(spark, seed, block, monkeypatch):
    monkeypatch.setattr(O, "BLOCK", block)
    monkeypatch.setattr(O, "VERIFY_BLOCK", block)
    rows = cases(seed)
    table = spark.createDataFrame([(*r, 0, 0) for r in rows], SCHEMA).repartition(4)
    got = sorted(str((r.doc_id, r.n_shingles, r.component_id)) for r in O.components(table, 4, 85).collect())
    assert got == brute(rows, 4, 85)


def test_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    got = sorted(str((r.doc_id, r.n_shingles, r.component_id)) for r in O.components(docs, 4, 85).collect())
    assert got == brute(rows, 4, 85)


def test_empty(spark):
    assert O.components(spark.createDataFrame([], SCHEMA)).count() == 0


def test_divide_skip_against_counting():
    rng = np.random.default_rng(1)
    for _ in range(200):
        sets = [np.unique(rng.integers(0, 40, rng.integers(1, 30))) for _ in range(rng.integers(1, 12))]
        query, least = np.unique(rng.integers(0, 40, 20)), int(rng.integers(1, 12))
        tokens, owner = np.concatenate(sets), np.repeat(np.arange(len(sets)), [len(s) for s in sets])
        order = np.lexsort((owner, tokens))
        found, count = O.divide_skip(query, tokens[order], owner[order], least, float(rng.choice([0.01, 0.5])))
        assert dict(zip(found.tolist(), count.tolist())) == {i: c for i, s in enumerate(sets) if (c := len(np.intersect1d(s, query))) >= least}


def test_bits_never_exceed_the_difference():
    rng = np.random.default_rng(2)
    for _ in range(50):
        x = np.unique(rng.integers(0, 2**52, rng.integers(1, 900), dtype=np.uint64))
        y = np.unique(np.concatenate([x[: rng.integers(len(x) // 2, len(x) + 1)], rng.integers(0, 2**52, 20, dtype=np.uint64)]))
        n = np.array([len(x), len(y)])
        if n.max() >= 2 * n.min():
            continue
        bits = O.Bits(O.parity(np.repeat([0, 1], n), np.concatenate([x, y]), n))
        got = bits.apart(np.array([0]), np.array([1]))[0]
        assert got <= len(np.setxor1d(x, y)) and (got - len(np.setxor1d(x, y))) % 2 == 0


def test_later_pairs():
    got = [(int(a), int(b)) for i, j in O.later_pairs(np.array([3, 1, 2, 0, 4]), 2) for a, b in zip(i, j)]
    assert got == [(0, 1), (0, 2), (1, 2), (4, 5), (6, 7), (6, 8), (6, 9), (7, 8), (7, 9), (8, 9)]
