import random

from corespan.llm.components import least_labels


def test_long_chains_against_union_find(spark):
    """Chains whose ids have nothing to do with their order, as ids from a hash shuffle."""
    rng = random.Random(4)
    ids = rng.sample(range(10**9), 4000)
    links = [(ids[i], ids[i + 1]) for i in range(3999) if i not in (1499, 2999, 3009)]
    rng.shuffle(links)
    parent = {v: v for v in ids}

    def root(v):
        while parent[v] != v:
            parent[v] = parent[parent[v]]
            v = parent[v]
        return v

    for a, b in links:
        x, y = sorted((root(a), root(b)))
        parent[y] = x
    got = {r.v: r.label for r in least_labels(spark.createDataFrame(links, "a bigint, b bigint")).collect()}
    assert got == {v: root(v) for v in ids}
