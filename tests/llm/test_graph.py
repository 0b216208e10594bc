"""Connected components against a union-find."""

import random

import pytest

from gridsieve.llm.graph import components


def brute(links):
    root = {x: x for link in links for x in link}

    def find(x):
        while root[x] != x:
            root[x] = x = root[root[x]]
        return x

    for a, b in links:
        p, q = sorted((find(a), find(b)))
        root[q] = p
    return {x: find(x) for x in root}


def named(n, seed=1):
    return list({random.Random(seed * 10**6 + k).getrandbits(63) - (1 << 62): None for k in range(n)})


PATH, SORTED = named(1000), sorted(named(1000, 2))
STAR = named(300, 3)
SHAPES = {
    "path": list(zip(PATH, PATH[1:])),
    "sorted path": list(zip(SORTED, SORTED[1:])),
    "star": [(STAR[0], x) for x in STAR[1:]] + [(STAR[7], STAR[0])],
    "many": [(random.Random(k).choice(PATH), random.Random(k + 10**6).choice(SORTED)) for k in range(600)] + [(PATH[0], PATH[0])],
}


@pytest.mark.parametrize("shape", SHAPES)
def test_settles_on_every_shape(spark, shape):
    got = components(spark.createDataFrame(SHAPES[shape], "a long, b long")).collect()
    want = brute([x for x in SHAPES[shape] if x[0] != x[1]])
    assert len(got) == len(want) and {r["node"]: r["root"] for r in got} == want


def test_no_links(spark):
    assert components(spark.createDataFrame([(1, 1)], "a long, b long")).count() == 0
