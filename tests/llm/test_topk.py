import numpy as np
import pytest

from corespan.llm import topk as T

SCHEMA = "vec_id bigint, embedding array<float>, score int, rank int"


def brute(vectors, queries, k):
    out = []
    for q in sorted(queries):
        scores = sorted((-sum(a * b for a, b in zip(vectors[q], v)), i) for i, v in vectors.items() if i != q)
        out += [(q, r + 1, i, -s) for r, (s, i) in enumerate(scores[:k])]
    return out


@pytest.mark.parametrize("shape", ["sphere", "lengths", "clusters"])
def test_against_brute_force(spark, shape, monkeypatch):
    monkeypatch.setattr(T, "SEEDS", 64)
    monkeypatch.setattr(T, "BUCKET", 50)
    rng = np.random.default_rng(1)
    x = rng.standard_normal((700, 8))
    if shape == "sphere":
        x /= np.linalg.norm(x, axis=1, keepdims=True)
    elif shape == "lengths":
        x *= rng.pareto(1.5, (700, 1))
    else:
        x = np.repeat(x[:14], 50, axis=0) + 0.01 * x
    x[5:9] = x[4]
    rows = [(i, [float(v) for v in row], 0, 0) for i, row in enumerate(x.astype(np.float32))]
    vectors = T.integer_vectors(spark.createDataFrame(rows, SCHEMA).repartition(3))
    got = sorted(tuple(r) for r in T.top_products(vectors, vectors.where("id % 7 = 0"), 5, query_block=40).collect())
    ints = {i: [int(np.floor(256 * float(np.float32(v)))) for v in row] for i, row, *_ in rows}
    assert got == brute(ints, [i for i in ints if i % 7 == 0], 5)


def test_odd_rows(spark):
    rows = [(50, [1.0, 2.0], 0, 0), (1, None, 0, 0), (2, [], 0, 0), (3, [1.0, None], 0, 0), (4, [float("nan"), 1.0], 0, 0), (100, [float("inf"), 1.0], 0, 0), (None, [1.0, 1.0], 0, 0), (6, [0.5, 0.5], 0, 0), (6, [0.5, 0.5], 0, 0), (7, [0.0, 0.0], 0, 0)]
    table = spark.createDataFrame(rows, SCHEMA)
    vectors = T.integer_vectors(table)
    got = sorted(tuple(r) for r in T.top_products(vectors, vectors.where("id % 50 = 0"), 5).collect())
    assert got == [(50, 1, 6, 256 * 128 + 512 * 128), (50, 2, 7, 0)]
    assert T.top_products(vectors.where("false"), vectors.where("false"), 5).count() == 0


def test_coordinates_prune_nothing_that_counts():
    rng = np.random.default_rng(2)
    p = rng.standard_normal((3000, 4))
    lengths = np.linalg.norm(p, axis=1)
    for q in rng.standard_normal((20, 4)):
        cos = p @ q / lengths / np.linalg.norm(q)
        for t in (0.3, 0.8, 0.95):
            assert T.coordinate_mask(q, p, np.linalg.norm(q), lengths, t)[cos >= t].all()
