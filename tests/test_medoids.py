"""Medoids of clusters above the former sample size."""

import numpy as np

from headmod.taxonomy import clusters


def test_medoid_of_a_large_cluster_is_exact(spark):
    vecs = np.random.default_rng(4).normal(size=(1500, 3))
    points = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(vecs)], "item long, vec array<double>")
    want = int(np.sqrt(((vecs[:, None] - vecs[None]) ** 2).sum(axis=2)).sum(axis=1).argmin())
    assert {r.medoid for r in clusters.k_medoids(points, 1).collect()} == {want}
    assert {r.medoid for r in clusters.k_medoids(points, 1, sample=100).collect()} != {want}


def test_sparse_medoids_by_brute_force(spark):
    """Rounds over listed distances give what rounds over the whole matrix give."""
    rng = np.random.default_rng(6)
    n, k = 40, 5
    whole = np.ones((n, n))
    np.fill_diagonal(whole, 0)
    for _ in range(160):
        a, b = rng.integers(0, n, 2)
        if a != b:
            whole[a, b] = whole[b, a] = round(float(rng.uniform(0.05, 0.95)), 3)
    name = [f"c{i:02}" for i in range(n)]
    weight = rng.integers(1, 100, n)
    medoids = sorted(range(n), key=lambda i: (-weight[i], name[i]))[:k]
    for r in range(3):
        own = []
        for i in range(n):
            near = min(medoids, key=lambda m: (round(whole[i, m], 9), name[m]))
            own.append(near if whole[i, near] < 1 else min(medoids, key=lambda m: name[m]))
        if r < 2:
            medoids = []
            for m in sorted(set(own)):
                members = [i for i in range(n) if own[i] == m]
                medoids.append(min(members, key=lambda i: (round(sum(whole[i, j] for j in members), 9), name[i])))
    rows = [(name[a], name[b], float(whole[a, b])) for a in range(n) for b in range(a + 1, n) if whole[a, b] < 1]
    items = spark.createDataFrame([(name[i], int(weight[i])) for i in range(n)], "item string, weight long")
    got = {r.item: r.medoid for r in clusters.k_medoids_sparse(spark.createDataFrame(rows, "a string, b string, dist double"), items, k, 3).collect()}
    assert got == {name[i]: name[m] for i, m in enumerate(own)}
