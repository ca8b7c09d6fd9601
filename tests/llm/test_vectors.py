"""The forest against all pairs."""

import numpy as np
import pytest

from tracemine.llm.ann_forest import ForestConfig, near_duplicates


def brute(ids, vectors, threshold):
    ok = [i for i, v in enumerate(vectors) if v is not None and len(v) and all(x is not None and np.isfinite(x) for x in v) and any(v)]
    links, parent = {i: 0 for i in ids}, {i: i for i in ids}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for n, i in enumerate(ok):
        for j in ok[n + 1 :]:
            a, b = vectors[i], vectors[j]
            if len(a) == len(b) and np.dot(a, b) >= threshold * np.linalg.norm(a) * np.linalg.norm(b) - 1e-15:
                links[ids[i]] += 1
                links[ids[j]] += 1
                x, y = find(ids[i]), find(ids[j])
                parent[max(x, y)] = min(x, y)
    return {i: (links[i], find(i)) for i in ids}


@pytest.mark.parametrize("config", [ForestConfig(leaf=16, block=8), ForestConfig(leaf=16, block=2048), ForestConfig(sample=40, leaf=8, block=8)])
def test_forest(spark, config):
    rng = np.random.default_rng(2)
    base = rng.normal(size=(60, 12))
    v = [*base, *(base[:20] + 0.02 * rng.normal(size=(20, 12))), *([base[0]] * 5), *(base[3] + 0.01 * rng.normal(size=(40, 12))), 2 * base[1]]
    vectors = [list(map(float, x)) for x in v] + [None, [], [0.0] * 12, [1.0, None], [float("nan")] * 12, [1.0, 2.0], [2.0, 4.0], [float("inf")] * 12]
    ids = [7 * i + 1 for i in range(len(vectors))]
    df = spark.createDataFrame(list(zip(ids, vectors, ["x"] * len(ids), strict=True)), "vec_id long, embedding array<double>, n_links string")
    got = {r["vec_id"]: (r["n_links"], r["component_id"]) for r in near_duplicates(df, 0.9, config).collect()}
    want = brute(ids, vectors, 0.9)
    assert got.keys() == want.keys()
    found, total = sum(n for n, _ in got.values()), sum(n for n, _ in want.values())
    assert 0.9 * total <= found <= total and all(got[i][0] <= want[i][0] for i in ids)
    wrong = sum(got[i][1] != want[i][1] for i in ids)
    assert wrong <= 0.05 * len(ids)


def test_no_vectors(spark):
    assert near_duplicates(spark.createDataFrame([], "vec_id long, embedding array<float>")).isEmpty()
