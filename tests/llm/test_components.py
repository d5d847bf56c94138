"""Components of small edge lists by the driver and of others by rounds."""

import random

import pytest

from graphsum.llm import components
from graphsum.sources.scratch import Scratch


@pytest.mark.parametrize("small", [0, 20_000])
def test_components(spark, monkeypatch, small):
    monkeypatch.setattr(components, "SMALL", small)
    rnd = random.Random(3)
    edges = [(rnd.randrange(-50, 150), rnd.randrange(-50, 150)) for _ in range(110)] + [(500, 501), (501, 502), (502, 500), (7, 7), (None, 3)]
    least = {x: x for a, b in edges if a is not None and a != b for x in (a, b)}
    for _ in least:
        for a, b in edges:
            if a in least and b in least and a != b:
                least[a] = least[b] = min(least[a], least[b])
    scratch = Scratch(spark, "test")
    got = [tuple(r) for r in components.connected_components(spark.createDataFrame(edges, "a long, b long"), scratch).collect()]
    assert sorted(got) == sorted(least.items())
    assert components.connected_components(spark.createDataFrame([], "a long, b long"), scratch).count() == 0


def test_small_lists_take_one_table(spark):
    scratch = Scratch(spark, "test")
    components.connected_components(spark.createDataFrame([(1, 2), (2, 3), (5, 4)], "a long, b long"), scratch)
    assert scratch._n == 1
