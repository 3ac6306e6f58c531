import zlib
from collections import defaultdict

import numpy as np
import pytest

from corespan.llm import packing as P

tokenizers = pytest.importorskip("tokenizers")


def verify(got, texts, window=2048):
    tok = tokenizers.Tokenizer.from_file(P.tokenizer_path())
    ids = {k: [*tok.encode(t or "", add_special_tokens=False).ids, 1] for k, t in texts.items()}
    covered, windows = defaultdict(int), defaultdict(list)
    for r in got:
        part = ids[r.doc_id][r.start : r.start + r.length]
        assert len(part) == r.length > 0 and r.doc_tokens == len(ids[r.doc_id])
        assert zlib.crc32(np.array(part, "<u4").tobytes()) == r.ids_crc32
        covered[r.doc_id] += r.length
        windows[r.sequence_id].append((r.offset, r.length))
    for parts in windows.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= window
    return ids, covered, windows


def test_documents(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    ids, covered, windows = verify(P.pack(docs).collect(), {r.doc_id: r.text for r in docs.collect()})
    assert {k: len(v) for k, v in ids.items()} == dict(covered)
    assert sum(covered.values()) / (2048 * len(windows)) > 0.95
    assert sorted(x.asDict().values().__str__() for x in P.pack(docs).collect()) == sorted(x.asDict().values().__str__() for x in P.pack(docs).collect())


def test_file_order(spark):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    ids, covered, _ = verify(P.pack(docs, by_file_order=True, shard_docs=64).collect(), {r.doc_id: r.text for r in docs.collect()})
    assert {k: len(v) for k, v in ids.items()} == dict(covered)


def test_parts_give_the_tokenizer_s_ids():
    encoder = P.WordEncoder(P.tokenizer_path())
    tok = tokenizers.Tokenizer.from_file(P.tokenizer_path())
    rng = np.random.default_rng(5)
    some = ["word", "Word", "WORD!!", "it's", "don't.", "'s", "é", "É,", "İx", "ΑΣ.", "3.14", "a1,", "...", "!!", "<|endoftext|>", "x<|endoftext|>", "日本語、", "e\u0301", "\t", "\x1c", "\u00a0b", "ﬁ", "ß", "a\u200bb", "_", "a_b", "--", "(x)", "\U0001f600!", "x'", "x'll,", "ǅ", ""]
    for _ in range(3000):
        text = "".join(rng.choice(some) + rng.choice([" ", "", "\n"]) for _ in range(rng.integers(1, 8)))
        assert np.frombuffer(encoder.encode([text])[0], "<u4").tolist() == tok.encode(text, add_special_tokens=False).ids, repr(text)


def test_padding_shrinks_with_the_stream():
    rng = np.random.default_rng(4)
    waste = []
    for n in (500, 5000, 50_000):
        sizes = np.minimum(rng.exponential(800, n).astype(int) + 1, 2048)
        number, _ = P.sum_of_squares(sizes)
        waste.append(1 - sizes.sum() / (2048 * (number.max() + 1)))
    assert waste[0] > waste[1] > waste[2] and waste[2] < 0.01


def test_odd_rows(spark):
    schema = "doc_id bigint, text string, length int, shard string"
    rows = [(1, None, 1, "a"), (2, "", 1, "a"), (None, "Some <|endoftext|> words\t'Tis é é   x", 1, "a"), (2**60 + 1, "a b\n\n  c", 1, "a"), (5, "many words " * 40_000, 1, "a")]
    got = P.pack(spark.createDataFrame(rows + rows[-1:], schema)).collect()
    _, covered, _ = verify(got, {r[0]: r[1] for r in rows})
    assert covered[5] == 2 * 80_001 and covered[1] == covered[2] == 1
    assert P.pack(spark.createDataFrame([], schema)).count() == 0


def test_rule_against_plain_search():
    rng = np.random.default_rng(2)
    window = 12
    sizes = rng.integers(1, 13, 400)
    number, offset = P.sum_of_squares(sizes, window)
    fills: dict[int, int] = {}
    for size, k, at in zip(sizes, number, offset):
        def squares(f):
            count = np.bincount([x for x in f.values() if x < window], minlength=window)
            return int((count**2).sum())

        options = [squares({**fills, key: fill + size}) for key, fill in [(-1, 0), *fills.items()] if fill + size <= window]
        assert fills.get(k, 0) == at
        fills[k] = at + size
        assert squares(fills) == min(options)
