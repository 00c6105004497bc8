"""Paths that only large inputs take, forced by small limits, against the plain result."""

import random

import pytest
from pyspark.sql import Window
from pyspark.sql import functions as F

from spatial_anon.functions import geometry
from spatial_anon.operators import audit, baselines, measures, ranks
from spatial_anon.plans import surface
from spatial_anon.sources import locations


def _points(spark, n, seed=1):
    rng = random.Random(seed)
    return spark.createDataFrame([(i * 37 % 1009, 0, rng.randrange(65536), rng.randrange(65536)) for i in range(n)], "id bigint, k bigint, x int, y int")


@pytest.mark.parametrize("disjoint", [True, False])
def test_samples_equal_a_global_sort(spark, monkeypatch, disjoint):
    points = _points(spark, 300)
    order = [r.id for r in points.orderBy(locations.sample_key(F.col("id")), "id").collect()]
    for cells in (1 << 16, 4):
        monkeypatch.setattr(locations, "KEY_CELLS", cells)
        for n, m in ((100, 20), (300, 10), (1, 1), (290, 10)):
            s = locations.sample_sets(points, n, m, disjoint)
            assert {r.user_id for r in s.users.collect()} == set(order[:n])
            assert {r.site_id for r in s.sites.collect()} == set(order[n : n + m] if disjoint else order[:m])


def test_split_takes_every_point(spark):
    points = _points(spark, 300)
    s = locations.split_sets(points, 8)
    assert s.users.count() + s.sites.count() == 300 and 10 < s.sites.count() < 80


def test_ranks_are_dense_with_ties(spark):
    df = spark.createDataFrame([(i % 3, i) for i in range(200)], "h bigint, id bigint")
    got = {r.id: r["rank"] for r in ranks.with_rank(df, ["h", "id"]).collect()}
    assert got == {i: p + 1 for p, i in enumerate(sorted(range(200), key=lambda i: (i % 3, i)))}


def test_sliding_windows_by_blocks(spark, monkeypatch):
    u, t = surface.example(spark, *(lambda r: ([(i, r.randrange(8), r.randrange(8)) for i in range(50)], [(1, 3, 3), (2, 6, 1)]))(random.Random(2)))
    ahead = Window.orderBy("rank").rowsBetween(0, 6)
    plain = u.select("rank", F.min("x").over(ahead).alias("x0"), F.max("h").over(ahead).alias("hi_h"), F.count(F.lit(1)).over(ahead).alias("c")).filter("c = 7").collect()
    for block in (1 << 16, 5):
        monkeypatch.setattr(geometry, "WINDOW_BLOCK", block)
        got = geometry.window_mbr(u, 7).select("rank", "x0", "hi_h").collect()
        assert sorted(got) == sorted((r["rank"], r.x0, r.hi_h) for r in plain)
    df = spark.createDataFrame([(i, v) for i, v in enumerate([5, 7, 4, 9, 4, 3, 8, 1])], "w bigint, v bigint")
    assert [r.m for r in geometry.running_min(df, "w", "v", "m", 3).orderBy("w").collect()] == [5, 5, 4, 4, 4, 3, 3, 1]
    least = {}
    for r in geometry.window_mbr(u, 7).collect():
        for s in t.collect():
            area = (max(r.x1, s.x) - min(r.x0, s.x)) * (max(r.y1, s.y) - min(r.y0, s.y))
            least[s.site_id] = min(area, least.get(s.site_id, area))
    assert measures.lower_bound(u, t, 7).head().lower_bound == sum(least.values())


def test_overlaps_by_cells(spark, monkeypatch):
    rng = random.Random(3)
    rows = [(i, lo, lo + rng.randrange(12)) for i, lo in enumerate(rng.sample(range(300), 40))]
    df = spark.createDataFrame(rows, "site_id bigint, lo bigint, hi bigint")
    expected, top = set(), None
    for i, lo, hi in sorted(rows, key=lambda r: (r[1], r[0])):
        if top is not None and lo <= top:
            expected.add((i, top))
        top = hi if top is None else max(top, hi)
    for bits in (16, 3):
        monkeypatch.setattr(audit, "CELL_BITS", bits)
        assert {(r.site_id, r.before) for r in audit.disjoint(df).collect()} == expected


def test_cover_equals_the_plain_greedy(spark):
    rng = random.Random(4)
    u, t = surface.example(spark, [(i, rng.randrange(8), rng.randrange(8)) for i in range(30)], [(i, rng.randrange(8), rng.randrange(8)) for i in range(5)])
    users, sites = {r["rank"]: (r.x, r.y) for r in u.collect()}, {r["rank"]: (r.site_id, r.x, r.y) for r in t.collect()}
    live, left, expected = set(users), set(sites), set()
    while left:
        offers = []
        for s in left:
            _, x, y = sites[s]
            best = sorted(((abs(users[r][0] - x) * abs(users[r][1] - y), r) for r in live))[:3]
            offers.append((sum(p for p, _ in best), s, [r for _, r in best]))
        _, s, got = min(offers)
        expected |= {(sites[s][0], r) for r in got}
        live -= set(got)
        left.discard(s)
    for index in (False, True):
        assert {(r.site_id, r["rank"]) for r in baselines.pairwise_cover(u, t, 3, index).collect()} == expected
