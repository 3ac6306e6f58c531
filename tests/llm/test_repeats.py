import hashlib
import random
from collections import Counter

import numpy as np
import pytest

from corespan.llm import repeats as R

SCHEMA = "doc_id bigint, text string, hits int, h int"


def brute(rows, parts, window):
    seen = Counter()
    for _, text in rows:
        p = parts(text or "")
        seen.update(tuple(p[i : i + window]) for i in range(len(p) - window + 1))
    out = []
    for key, text in rows:
        p = parts(text or "")
        gone = [False] * len(p)
        for i in range(len(p) - window + 1):
            if seen[tuple(p[i : i + window])] > 1:
                gone[i : i + window] = [True] * window
        out.append((key, p, gone))
    return out


def as_bytes(text):
    return [bytes([b]) for b in text.encode()]


def as_words(text):
    return text.encode().split()


def cases():
    rng = random.Random(5)
    vocab = ["ab", "b", "ca", "dé", "eee", "f"]
    prose = lambda n: " ".join(rng.choice(vocab) for _ in range(n))
    passage = prose(60)
    rows = [(1, None), (2, ""), (3, "a" * 300), (4, "a" * 30), (5, "x\x1cy z"), (None, prose(80)), (7, "ab " * 900), (7, "ab " * 900), (8, "word " * 3 + "q" * 5000)]
    for i in range(20, 50):
        rows.append((i, prose(rng.randint(0, 60)) + " " + passage[: rng.randint(10, 400)] + "\n" + prose(20)))
    rows += [(60, rows[-1][1]), (61, rows[-1][1] + "!"), (62, rows[-3][1])]
    return rows


@pytest.fixture(scope="module")
def table(spark):
    return spark.createDataFrame([(*r, 1, 2) for r in cases()], SCHEMA).repartition(5)


@pytest.mark.parametrize("limit", [4000, 1])
def test_bytes(table, limit, monkeypatch):
    monkeypatch.setattr(R, "GROUP_SLICES", limit)
    got = sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.n_spans, r.kept_sha256) for r in R.strip_byte_repeats(table, 50, 8).collect())
    want = []
    for key, p, gone in brute(cases(), as_bytes, 50):
        kept = b"".join(x for x, g in zip(p, gone) if not g)
        spans = sum(g and not (i and gone[i - 1]) for i, g in enumerate(gone))
        want.append((str(key), len(p), sum(gone), spans, hashlib.sha256(kept).hexdigest()))
    assert got == sorted(want)


@pytest.mark.parametrize("limit", [4000, 1])
def test_words(table, limit, monkeypatch):
    monkeypatch.setattr(R, "GROUP_SLICES", limit)
    got = sorted((str(r.doc_id), r.n_words, r.n_removed, r.kept_sha256) for r in R.strip_word_repeats(table, 7, 2).collect())
    want = [(str(key), len(p), sum(gone), hashlib.sha256(b" ".join(x for x, g in zip(p, gone) if not g)).hexdigest()) for key, p, gone in brute(cases(), as_words, 7)]
    assert got == sorted(want)


def first_kept(rows, order, parts, window):
    """Windows seen before, in the order of rows; rows equal in id and text count as one."""
    seen, out = {}, {}
    for key, text in sorted(set(rows), key=lambda r: (r[0] is not None, r[0] or 0, order[r])):
        p = parts(text or "")
        gone = [False] * len(p)
        for i in range(len(p) - window + 1):
            if seen.setdefault(tuple(p[i : i + window]), (key, text, i)) != (key, text, i):
                gone[i : i + window] = [True] * window
        out[key, text] = (len(p), sum(gone), [x for x, g in zip(p, gone, strict=True) if not g])
    return [(str(r[0]), *out[r]) for r in rows]


@pytest.mark.parametrize("limit", [4000, 1])
def test_the_first_copy_stays(spark, table, limit, monkeypatch):
    monkeypatch.setattr(R, "GROUP_SLICES", limit)
    order = {(r.doc_id, r.text): r.tk for r in spark.createDataFrame(cases(), "doc_id bigint, text string").selectExpr("doc_id", "text", "xxhash64(coalesce(text, '')) as tk").collect()}
    got = sorted((str(r.doc_id), r.n_bytes, r.n_removed, r.kept_sha256) for r in R.strip_byte_repeats(table, 50, 8, keep_first=True).collect())
    want = [(k, n, g, hashlib.sha256(b"".join(kept)).hexdigest()) for k, n, g, kept in first_kept(cases(), order, as_bytes, 50)]
    assert got == sorted(want)
    got = sorted((str(r.doc_id), r.n_words, r.n_removed, r.kept_sha256) for r in R.strip_word_repeats(table, 7, 2, keep_first=True).collect())
    want = [(k, n, g, hashlib.sha256(b" ".join(kept)).hexdigest()) for k, n, g, kept in first_kept(cases(), order, as_words, 7)]
    assert got == sorted(want)


def test_empty(spark):
    none = spark.createDataFrame([], SCHEMA)
    assert R.strip_byte_repeats(none).count() == 0 and R.strip_word_repeats(none).count() == 0


def test_longest_factors_against_brute_force():
    rng = np.random.default_rng(3)
    for _ in range(30):
        n, depth = int(rng.integers(9, 60)), int(rng.integers(1, 9))
        text = rng.integers(1, 3, n).astype(np.uint64)
        begin, group, at = np.array([0, n]), np.array([0]), np.arange(n - depth + 1)
        sa, lcp = R.suffix_array(text, R.prefix_ranks(text, begin, group, depth), at, depth)
        assert [tuple(text[i : i + depth]) for i in sa] == sorted(tuple(text[i : i + depth]) for i in at)

        def common(i, j):
            return next((k for k in range(depth) if text[i + k] != text[j + k]), depth)

        earlier, later = R.longest_factors(sa, lcp)
        for i, e, l in zip(sa, earlier, later):
            assert e == max([common(i, j) for j in at if j < i], default=0)
            assert l == max([common(i, j) for j in at if j > i], default=0)


def test_keep_first_leaves_one_copy():
    text = np.frombuffer(b"0123456789abcdefghij0123456789XYZ0123456789", np.uint8).astype(np.uint64)
    begin, group = np.array([0, len(text)]), np.array([0])
    assert np.flatnonzero(R.repeated_by_array(text, begin, group, 10, keep_first=True)).tolist() == [20, 33]
    assert np.flatnonzero(R.repeated_by_array(text, begin, group, 10)).tolist() == [0, 20, 33]


def test_deep_nodes_are_the_repeats():
    text = np.array([5, 6, 7, 8, 9, 5, 6, 7, 1, 5, 6, 7], np.uint64)
    at, node = R.deep_nodes(text, np.array([0, 12]), np.array([0]), 3)
    assert at.tolist() == [0, 5, 9] and len(set(node)) == 1
