"""Reductions against direct definitions, and translated updates against reducing anew."""

import random

import pytest

from densecore.maintain.general import DenseSubgraphs
from densecore.reduce import direct, reductions


def members(df):
    return sorted(tuple(r[0]) for r in df.collect())


def pairs(df):
    return sorted(map(tuple, df.collect()))


@pytest.fixture(scope="module")
def general(spark):
    rng = random.Random(2)
    edges = [(a, b) for a in range(11) for b in range(a + 1, 11) if rng.random() < 0.55]
    rng.shuffle(edges)
    return edges


def g(spark, edges):
    return spark.createDataFrame(edges, "a bigint, b bigint")


def test_reductions_match_direct(spark, general):
    h = g(spark, general)
    assert members(reductions.kcore(h).core(4)) == sorted((r.node,) for r in direct.kcore(h, 4).collect())
    assert members(reductions.truss(h).core(4)) == pairs(direct.truss(h, 4))
    assert members(reductions.nucleus(h, 3, 4).core(1)) == members(direct.nucleus(h, 3, 4, 1))
    assert members(reductions.truss(h).core(2)) == sorted(general)
    assert reductions.truss(h).clashes().isEmpty()


def test_numbers_give_every_level(spark, general):
    reduced = reductions.truss(g(spark, general))
    number = {tuple(r.members): r.number for r in reduced.numbers().collect()}
    assert {tuple(r.members): r.number for r in reduced.numbers("relax").collect()} == number
    for k in (3, 4):
        assert members(reduced.core(k)) == sorted(m for m, x in number.items() if x >= k)


def test_translated_updates(spark, general):
    change, base = general[:4], general[4:]
    for r, s in ((1, 2), (2, 3), (3, 4)):
        old, new = reductions.nucleus(g(spark, base), r, s).edges, reductions.nucleus(g(spark, general), r, s).edges
        want = sorted(map(tuple, new.exceptAll(old).collect()))
        assert sorted(map(tuple, reductions.delta_insert(g(spark, base), g(spark, change), r, s).collect())) == want
        assert sorted(map(tuple, reductions.delta_delete(g(spark, general), g(spark, change), r, s).collect())) == want


def test_single_butterfly_with_tail(spark):
    edges = spark.createDataFrame([(1, 1), (1, 2), (2, 1), (2, 2), (2, 3)], "u bigint, v bigint")
    want = [(1, 1), (1, 2), (2, 1), (2, 2)]
    assert members(reductions.bitruss(edges).core(1)) == want
    assert pairs(direct.bitruss(edges, 1)) == want
    less = edges.where("NOT (u = 1 AND v = 2)")
    engine, _ = DenseSubgraphs.of("bitruss", less).change(spark.createDataFrame([(1, 2)], "u bigint, v bigint"), True)
    assert members(engine.at(1)) == want


@pytest.mark.parametrize(("pattern", "k"), [("truss", 4), ("kcore", 4)])
def test_maintained_patterns(spark, general, pattern, k):
    change = g(spark, general[:4])
    engine, _ = DenseSubgraphs.of(pattern, g(spark, general[4:])).change(change, True)
    want = reductions.truss(g(spark, general)).core(k) if pattern == "truss" else reductions.kcore(g(spark, general)).core(k)
    assert members(engine.at(k)) == members(want)
    back, _ = engine.change(change, False)
    want = reductions.truss(g(spark, general[4:])).core(k) if pattern == "truss" else reductions.kcore(g(spark, general[4:])).core(k)
    assert members(back.at(k)) == members(want)
