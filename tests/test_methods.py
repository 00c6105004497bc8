"""Exactness of the methods against brute force, worked examples and degenerate inputs."""

import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from spatial_anon.functions import curve
from spatial_anon.operators import audit, baselines, bichrom, mono, partition, publish
from spatial_anon.operators.errors import InfeasibleAnonymity
from spatial_anon.plans import catalog, surface


def test_curve_fixture_values():
    known = {(0, 0): 0, (0, 1): 1, (1, 1): 2, (1, 0): 3, (0, 7): 21, (7, 7): 42, (7, 0): 63}
    assert {p: curve.hilbert_point(*p, 3) for p in known} == known


@pytest.mark.parametrize("order", [3, 5, 8, 16, 31])
def test_curve_expression_agrees_with_the_rule(spark, order):
    rng = random.Random(order)
    points = [(rng.randrange(1 << order), rng.randrange(1 << order)) for _ in range(200)]
    df = spark.createDataFrame(points, "x int, y int").withColumn("h", curve.hilbert(F.col("x"), F.col("y"), order))
    ix, iy = curve.hilbert_inverse(F.col("h"), order)
    for r in df.select("x", "y", "h", ix.alias("ix"), iy.alias("iy")).collect():
        assert r.h == curve.hilbert_point(r.x, r.y, order)
        assert (r.x, r.y) == (r.ix, r.iy)


def test_ranges_cover_a_box():
    ranges = curve.ranges_for_box(3, 2, 9, 13, 4, 8)
    for x, y in itertools.product(range(3, 10), range(2, 14)):
        h = curve.hilbert_point(x, y, 4)
        assert any(a <= h <= b for a, b in ranges)


def _instance(rng, n, m):
    point = lambda: (rng.randrange(16), rng.randrange(16))
    order = lambda ps: sorted(ps, key=lambda p: curve.hilbert_point(*p, 4))
    return order([point() for _ in range(n)]), order([point() for _ in range(m)])


def _columns(points):
    x, y = (np.array([p[i] for p in points], np.int64) for i in (0, 1))
    return x, y, np.array([curve.hilbert_point(*p, 4) for p in points], np.int64)


def _box(points):
    xs, ys = [p[0] for p in points], [p[1] for p in points]
    return (max(xs) - min(xs)) * (max(ys) - min(ys))


def test_partition_equals_enumeration():
    rng = random.Random(1)
    for _ in range(60):
        k, n = rng.randint(1, 3), rng.randint(3, 10)
        users, _ = _instance(rng, n, 1)

        def least(i):
            if i == 0:
                return 0
            return min((least(i - g) + _box(users[i - g : i]) for g in range(k, min(2 * k - 1, i) + 1)), default=float("inf"))

        ends = partition.solve(*_columns(users), k, "area")
        starts = [0, *ends[:-1]]
        assert all(k <= b - a <= 2 * k - 1 for a, b in zip(starts, ends))
        assert sum(_box(users[a:b]) for a, b in zip(starts, ends)) == least(n)


def test_blocks_give_the_sequential_partition(spark, monkeypatch):
    rng = random.Random(3)
    rows = sorted((curve.hilbert_point(x, y), i, x, y) for i, (x, y) in enumerate((rng.randrange(65536), rng.randrange(65536)) for _ in range(300)))
    users = spark.createDataFrame([(i, x, y, h, r + 1) for r, (h, i, x, y) in enumerate(rows)], "user_id bigint, x int, y int, h bigint, rank bigint")
    whole = {r.user_id: r.group_id for r in partition.partition_users(users, 4).collect()}
    parts = {r.user_id: r.group_id for r in partition.partition_users(users, 4, block=32).collect()}
    assert whole == parts
    monkeypatch.setattr(partition, "FAN", 3)  # tables and walks composed in a tree
    monkeypatch.setattr(partition, "BUNDLE", 2)
    for cost in ("area", "extent"):
        whole = {r.user_id: r.group_id for r in partition.partition_users(users, 3, cost).collect()}
        parts = {r.user_id: r.group_id for r in partition.partition_users(users, 3, cost, block=16).collect()}
        assert whole == parts


@pytest.mark.parametrize("cost", ["area", "extent"])
def test_ordered_clustering_equals_enumeration(cost):
    rng = random.Random(2)
    for _ in range(60):
        k, m = rng.randint(1, 2), rng.randint(1, 3)
        n = k * m + rng.randint(0, 3)
        users, sites = _instance(rng, n, m)
        u, s = _columns(users), _columns(sites)

        def price(start, j):
            if cost == "area":
                return _box([*users[start : start + k], sites[j]])
            hs = [*u[2][start : start + k], s[2][j]]
            return max(hs) - min(hs)

        best = min(sum(price(a, j) for j, a in enumerate(c)) for c in itertools.combinations(range(n - k + 1), m) if all(b - a >= k for a, b in itertools.pairwise(c)))
        for memory in ("bitmap", "full", "checkpoint"):
            slack, total, cells = bichrom.solve(*u, *s, k, cost, memory)
            starts = [j * k + w for j, w in enumerate(slack)]
            assert total == best == sum(price(a, j) for j, a in enumerate(starts))
            assert cells == (n + 1 - m * k) * m
            assert all(b - a >= k for a, b in itertools.pairwise(starts))


def test_extent_optimum_over_all_disjoint_sets():
    rng = random.Random(5)
    for _ in range(25):
        k, m, n = 2, 2, rng.randint(4, 6)
        users, sites = _instance(rng, n, m)
        u, s = _columns(users), _columns(sites)
        ext = lambda g, j: max(*(u[2][i] for i in g), s[2][j]) - min(*(u[2][i] for i in g), s[2][j])
        sets = [g for size in (k, k + 1) for g in itertools.combinations(range(n), size)]
        best = min(ext(a, 0) + ext(b, 1) for a in sets for b in sets if not set(a) & set(b))
        assert bichrom.solve(*u, *s, k, "extent")[1] == best


def test_worked_examples(spark):
    near = {(r.published, r.candidates, r.probability) for r in catalog.queries()["q_example_linkage"](spark, "").collect()}
    assert near == {("raw", 1, 1.0), ("cloaked", 2, 0.5)}
    totals = {r.method: r.total for r in catalog.queries()["q_example_order"](spark, "").collect()}
    assert totals == {"nearest": 36, "bichrom": 14, "mono": 36}
    stages = {(r.site_id, r.group_id, r.area, r.stage) for r in catalog.queries()["q_example_stages"](spark, "").collect()}
    assert stages == {(1, 1, 2, 1), (3, 3, 4, 1), (2, 2, 4, 2)}


def test_infeasible_inputs_raise(spark):
    u, t = surface.example(spark, [(1, 1, 5), (2, 0, 5), (3, 7, 6)], [(1, 4, 7), (2, 6, 0)])
    for run in (lambda: bichrom.map_sites(u, t, 2), lambda: mono.assign_by_stage(u, t, 2), lambda: baselines.nearest_users(u, t, 2), lambda: partition.partition_users(u, 4)):
        with pytest.raises(InfeasibleAnonymity):
            run().collect()


def test_no_slack_one_user_no_sites(spark):
    u, t = surface.example(spark, [(1, 1, 5), (2, 0, 5), (3, 7, 6), (4, 6, 5)], [(1, 4, 7), (2, 6, 0)])
    assert sorted((r.lo, r.hi) for r in bichrom.map_sites(u, t, 2).collect()) == [(1, 2), (3, 4)]
    assert bichrom.map_sites(u, t, 1).count() == 2
    assert bichrom.map_sites(u, t.limit(0), 2).count() == 0
    assert mono.assign_by_stage(u, t.limit(0), 2).count() == 0


def test_pruned_search_equals_all_pairs(spark, monkeypatch):
    rng = random.Random(9)
    u, t = surface.example(spark, [(i, rng.randrange(8), rng.randrange(8)) for i in range(60)], [(i, rng.randrange(8), rng.randrange(8)) for i in range(5)])
    groups = mono.group_boxes(partition.partition_users(u, 3))
    every = sorted((r.site_id, r.area, r.group_id) for r in mono.all_pairs(groups, t).collect())
    for bits in (6, 1):  # one level, and several
        monkeypatch.setattr(mono, "CELL_BITS", bits)
        assert sorted(mono.best_group(groups, t).collect()) == sorted(mono.best_group_direct(groups, t).collect())
        for count in (3, 100):
            got = sorted((r.site_id, r.area, r.group_id) for r in mono.cheapest_groups(groups, t, count).collect())
            assert got == [x for s in range(5) for x in [e for e in every if e[0] == s][:count]]


def test_stages_do_not_depend_on_lists(spark, monkeypatch):
    """Long lists, lists that run out, and rounds of the cluster give one mapping."""
    rng = random.Random(10)
    u, t = surface.example(spark, [(i, rng.randrange(8), rng.randrange(8)) for i in range(60)], [(i, rng.randrange(3), rng.randrange(3)) for i in range(12)])
    grouped = partition.partition_users(u, 3)
    for tie in ("rank", "random"):
        runs = []
        for listed, most in ((16, 10**6), (2, 10**6), (16, 0)):
            monkeypatch.setattr(mono, "LISTED", listed)
            monkeypatch.setattr(mono, "MAX_LISTED", most)
            runs.append(sorted((r.site_id, r.group_id, r.area, r.stage) for r in mono.assign_by_stage(u, t, 3, tie=tie, seed=5, grouped=grouped).collect()))
        assert runs[0] == runs[1] == runs[2] and len(runs[0]) == 12


def test_published_sets_are_anonymous(spark):
    rng = random.Random(4)
    u, t = surface.example(spark, [(i, rng.randrange(8), rng.randrange(8)) for i in range(40)], [(i, rng.randrange(8), rng.randrange(8)) for i in range(4)])
    mapping = bichrom.map_sites(u, t, 3)
    ranks = publish.interval_members(mapping)
    assert all(r.violations == 0 for r in audit.k_anonymous(ranks, u, t, mapping, 3).collect())
    assert not audit.consecutive(ranks).collect() and not audit.disjoint(mapping).collect()
    attack = audit.linkage_attack(publish.publish(u, t, ranks, mapping), t).collect()
    assert all(r.probability <= 1 / 3 for r in attack)
