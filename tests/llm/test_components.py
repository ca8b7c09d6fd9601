import random

import pytest

from tracemine.llm import components as cc


def brute(links):
    parent = {}

    def find(x):
        parent.setdefault(x, x)
        while parent[x] != x:
            x = parent[x]
        return x

    for a, b in links:
        a, b = find(a), find(b)
        parent[max(a, b)] = min(a, b)
    return {x: find(x) for x in parent}


@pytest.mark.parametrize("kind", ["path", "star", "random", "many"])
@pytest.mark.parametrize("share", [7, 250_000])
def test_components(spark, monkeypatch, kind, share):
    monkeypatch.setattr(cc, "SHARE", share)
    rng = random.Random(4)
    links = {
        "path": [(i, i + 1) for i in range(60)],
        "star": [(100, i) for i in range(60)],
        "random": [(rng.randrange(80), rng.randrange(80)) for _ in range(60)],
        "many": [(10 * (i % 9) + rng.randrange(10), 10 * (i % 9) + rng.randrange(10)) for i in range(200)],
    }[kind]
    df = spark.createDataFrame([*links, *links[:5], (3, 3), (None, 4)], "u long, v long").repartition(8)
    got = {r["node"]: r["component_id"] for r in cc.components(df).collect()}
    assert got == {k: v for k, v in brute([x for x in links if x[0] != x[1]]).items()}


def test_no_links(spark):
    assert cc.components(spark.createDataFrame([], "u long, v long")).isEmpty()
