"""Components against union-find, in one task and by rounds."""

import random

import pytest

from linkmesh.operators import components
from linkmesh.staging import Stage


def union_find(edges):
    parent = {}

    def find(x):
        while parent.setdefault(x, x) != x:
            x = parent[x]
        return x

    for u, v in edges:
        p, q = sorted((find(u), find(v)))
        parent[q] = p
    return {x: find(x) for x in parent}


@pytest.mark.parametrize("limit", [components.ONE_TASK, 20])
def test_components_match_union_find(spark, monkeypatch, limit):
    monkeypatch.setattr(components, "ONE_TASK", limit)
    rng = random.Random(limit)
    chain = [(f"c{i:04d}", f"c{i + 1:04d}") for i in range(600)]
    back = [(f"d{i:04d}", f"d{i - 1:04d}") for i in range(1, 300)]
    star = [("hub", f"s{i}") for i in range(400)]
    loose = [(f"r{rng.randrange(500)}", f"r{rng.randrange(500)}") for _ in range(350)]
    edges = chain + back + star + loose + [("x", "x"), ("é", "z")] * 3
    rng.shuffle(edges)
    frame = spark.createDataFrame(edges + [(None, "n"), ("n", None)], "u string, v string").repartition(5)
    got = {r["node"]: r["label"] for r in components.connected_components(frame, "u", "v", Stage(spark, "t")).collect()}
    assert got == union_find(edges)


def test_no_edges_no_components(spark):
    frame = spark.createDataFrame([], "u long, v long")
    assert components.connected_components(frame, "u", "v", Stage(spark, "t")).count() == 0
