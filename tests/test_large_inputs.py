"""What large tables need of the searches: shards of items and parts of sites, against the plain result."""

import random
import threading

import numpy as np
import pandas as pd
import pytest

from spatial_anon.operators import audit, baselines, bichrom, mono
from spatial_anon.operators.errors import InfeasibleAnonymity
from spatial_anon.plans import catalog, surface, workloads
from spatial_anon.streaming import windows

SF = "/root/testdata/sf0.001"


def _draw(n, m, seed):
    rng = random.Random(seed)
    at = lambda c: [(i, rng.randrange(8), rng.randrange(8)) for i in range(c)]
    return at(n), at(m)


def test_shards_and_parts_give_the_cheapest_groups(spark, monkeypatch):
    u, t = surface.example(spark, *_draw(60, 5, 9))
    groups = mono.group_boxes(mono.partition_users(u, 3))
    every = sorted((r.site_id, r.area, r.group_id) for r in mono.all_pairs(groups, t).collect())
    monkeypatch.setattr(mono, "SHARD_BITS", 2)
    monkeypatch.setattr(mono, "SITE_BITS", 1)
    for bits in (6, 1):
        monkeypatch.setattr(mono, "CELL_BITS", bits)
        for count in (1, 3, 100):
            got = sorted((r.site_id, r.area, r.group_id) for r in mono.cheapest_groups(groups, t, count).collect())
            assert got == [x for s in range(5) for x in [e for e in every if e[0] == s][:count]]


def test_no_more_than_the_cheapest_leave_a_task():
    """Flat groups in a line with the site all cost nothing, so that no bound tells them apart."""
    groups = pd.DataFrame({"group_id": range(1, 501), "x0": range(500), "y0": 7, "x1": range(1, 501), "y1": 7})
    sites = pd.DataFrame({"site_id": [8], "site_rank": [1], "sx": [250], "sy": [7]})
    got = mono._cheapest(16, 64)(groups, sites)
    assert got.group_id.tolist() == list(range(1, 17)) and not np.any(got.area)


def test_every_pair_is_priced_in_tasks(spark, monkeypatch):
    """The theta join returns a row for each site and shard; coordinates off the lattice are priced in 64 bits."""
    sites = pd.DataFrame({"site_id": [1, 2], "site_rank": [1, 2], "sx": [0, 100_000], "sy": [0, 100_000]})
    groups = pd.DataFrame({"group_id": [3, 1, 2], "x0": [0, 0, 5], "y0": [9, 9, 5], "x1": [100_000, 100_000, 6], "y1": [100_000, 100_000, 6]})
    assert mono._least_of_all(groups, sites).to_numpy().tolist() == [[1, 1, 2, 36], [2, 2, 2, 99_995 * 99_995]]
    u, t = surface.example(spark, *_draw(60, 5, 11))
    boxes = mono.group_boxes(mono.partition_users(u, 3))
    least = {}
    for r in mono.all_pairs(boxes, t).collect():
        least[r.site_id] = min(least.get(r.site_id, (r.area, r.group_id)), (r.area, r.group_id))
    monkeypatch.setattr(mono, "SHARD_BITS", 2)
    assert {r.site_id: (r.area, r.group_id) for r in mono.best_group_direct(boxes, t).collect()} == least


def test_attack_by_shards_and_cells(spark, monkeypatch):
    rng = random.Random(12)
    rows = []
    for i in range(1, 71):
        x, y = rng.randrange(12), rng.randrange(12)
        rows.append((i, None, None, x, y, x + rng.randrange(3), y + rng.randrange(3)) if i % 3 else (i, x, y, None, None, None, None))
    items = spark.createDataFrame(rows, "pub_id bigint, x int, y int, x0 int, y0 int, x1 int, y1 int")
    sites = [(i, rng.randrange(20), rng.randrange(20)) for i in range(9)]
    expected = {}
    for i, sx, sy in sites:
        d2 = []
        for _, x, y, x0, y0, x1, y1 in rows:
            x0, y0, x1, y1 = (x, y, x, y) if x0 is None else (x0, y0, x1, y1)
            d2.append(max(x0 - sx, sx - x1, 0) ** 2 + max(y0 - sy, sy - y1, 0) ** 2)
        expected[i] = d2.count(min(d2))
    schedule = spark.createDataFrame(sites, "site_id bigint, x int, y int")
    for shard, cell in ((18, 64), (4, 3), (2, 1)):
        monkeypatch.setattr(audit, "SHARD_BITS", shard)
        monkeypatch.setattr(audit, "CELL", cell)
        got = audit._nearest_items(pd.DataFrame({"x0": [3, 5, 3], "y0": 0, "x1": [3, 5, 3], "y1": 0}), pd.DataFrame({"site_id": [1], "sx": [4], "sy": [0]}))
        assert got.to_numpy().tolist() == [[1, 1, 3]]
        assert {r.site_id: r.candidates for r in audit.linkage_attack(items, schedule).collect()} == expected


def test_first_column_holds_no_sequence_of_all_slacks(spark):
    u, t = surface.example(spark, *_draw(12, 2, 13))
    plan = bichrom.first_column(u, t, 300_000, 2, 3)._jdf.queryExecution().optimizedPlan().toString()
    assert len(plan) < 100_000


def test_cells_are_counted_without_solving(spark, monkeypatch):
    monkeypatch.setattr(bichrom, "MAX_CELLS", 1)
    r = catalog.queries()["q_ordered_cells"](spark, SF).head()
    points = spark.read.parquet(f"{SF}/orders.parquet").count()
    assert r.cells % r.column_cells == 0 and 0 < r.cells // r.column_cells < points // 50
    assert r.column_cells == points - r.cells // r.column_cells + 1 - 5 * (r.cells // r.column_cells)
    with pytest.raises(InfeasibleAnonymity):
        bichrom.count_cells(surface.example(spark, *_draw(3, 2, 1))[1], 3, 2, 2)


def test_grids_with_sql_do_not_depend_on_the_tables(spark, monkeypatch):
    asked = []
    monkeypatch.setattr(workloads, "run", lambda s, d, w, m: asked.append(w.full) or [])
    catalog.queries()["q_w8"](spark, "anywhere")
    assert asked == [[("price_date_orders", 10_000, 200, 5), ("value_clock_events", 9803, 196, 5), ("embedding_plane", 483, 16, 5)]]


def test_the_entry_gives_a_region_for_each_site(spark):
    import __spark_entry__ as e

    assert e.entry(spark).select("site_id").distinct().count() == 20


def test_streams_leave_their_rows_in_files(spark):
    """The result of a stream does not lie on the driver, and the session's state store stays as it was."""
    d = SF.replace("sf0.001", "sf0.01")
    before = spark.conf.get(windows.STATE[0], None)
    for name, rows in (("q_stream_dedup", 10_000), ("q_stream_session", None)):
        out = catalog.queries()[name](spark, d)
        assert out.inputFiles() and (rows is None or out.count() == rows)
    assert spark.conf.get(windows.STATE[0], None) == before


def test_the_source_and_the_curve_take_given_tables(spark):
    orders = spark.read.parquet(f"{SF}/orders.parquet").count()
    for name in ("q_point_source", "q_example_curve"):
        out = catalog.queries()[name](spark, SF)
        assert out.count() == orders and "orders" in catalog.oracle_sql()[name]
    step = lambda v: (v * 1103515245 + 12345) % 2147483648
    for r in catalog.queries()["q_point_source"](spark, SF).limit(20).collect():
        x = step(r.id % surface.POINTS)
        assert (r.x, r.y, r.wkt) == (x >> 15, step(x) >> 15, f"POINT({x >> 15} {step(x) >> 15})")
    # The worked example's order.
    known = spark.createDataFrame([(1, 0, 5), (6, 1, 6), (3, 2, 7), (5, 4, 5), (2, 5, 2), (4, 6, 0)], "id bigint, x int, y int")
    wide = known.selectExpr("id", "x << 13 AS x", "y << 13 AS y")
    assert {r.user_id: r["rank"] for r in surface.coarse(wide).collect()} == {1: 1, 6: 2, 3: 3, 5: 4, 2: 5, 4: 6}


def test_nearest_users_by_shards(spark, monkeypatch):
    """A crowded place sends no more than `count` users a site and shard; lists longer than a shard, ties and long turns come out whole."""
    crowd = pd.DataFrame({"user_rank": range(1, 5001), "ux": 7, "uy": 7})
    sites = pd.DataFrame({"site_id": [1, 2], "sx": [7, 900], "sy": [7, 7], "bound": [None, 5]})
    assert baselines._nearest_in_shard(3)(crowd, sites)[["site_id", "user_rank", "d2"]].to_numpy().tolist() == [[1, 1, 0], [1, 2, 0], [1, 3, 0]]
    users, places = _draw(60, 7, 15)
    u, t = surface.example(spark, users, places)
    at = {r["rank"]: (r.x, r.y) for r in u.collect()}
    turns = {o: [r.site_id for r in baselines.site_order(t, o).orderBy("turn", "site_id").collect()] for o in ("given", "curve", "random")}
    monkeypatch.setattr(baselines, "SHARD_BITS", 3)
    monkeypatch.setattr(baselines, "FIRST", 1)
    near = {s: sorted(((ux - x) ** 2 + (uy - y) ** 2, r) for r, (ux, uy) in at.items()) for s, x, y in places}
    for count in (1, 5, 20, 60):
        got = {}
        for r in baselines.nearest(t, u, count).orderBy("place").collect():
            got.setdefault(r.site_id, []).append((r.d2, r.user_rank))
        assert got == {s: v[:count] for s, v in near.items()}
    lists = baselines.first_lists(u, t, 8)
    for order, sequence in turns.items():
        taken, expected = set(), set()
        for s in sequence:
            own = [r for _, r in near[s] if r not in taken][:8]
            taken.update(own)
            expected |= {(s, r) for r in own}
        assert {(r.site_id, r["rank"]) for r in baselines.nearest_users(u, t, 8, order, lists=lists).collect()} == expected


def test_the_pruned_clustering_is_that_of_the_whole_matrix(spark, monkeypatch):
    """Same slacks, ties alike, for any sizes of cells and reach; and no limit of cells holds it up."""
    rng = np.random.default_rng(16)
    for i in range(300):
        for name, of in (("CELL", (1, 2, 8)), ("CELLS", (1, 2, 4)), ("REACH", (0, 1, 3, 10))):
            monkeypatch.setattr(bichrom, name, int(rng.choice(of)))
        k, m, side = int(rng.integers(1, 5)), int(rng.integers(1, 10)), int(rng.choice((3, 8, 1000)))
        n = k * m + int(rng.integers(0, 60))
        uh, sh = (np.sort(rng.integers(0, side * side, c)) for c in (n, m))
        # Places along the curve, or anywhere.
        at = [uh % side, uh // side, uh, sh % side, sh // side, sh] if i % 2 else [*rng.integers(0, side, (2, n)), uh, *rng.integers(0, side, (2, m)), sh]
        for cost in ("area", "extent"):
            whole, pruned = bichrom.solve(*at, k, cost), bichrom.solve_pruned(*at, k, cost)
            assert whole[0].tolist() == pruned[0].tolist() and whole[1:] == pruned[1:]
    u, t = surface.example(spark, *_draw(40, 4, 17))
    expected = sorted(bichrom.map_sites(u, t, 3, memory="bitmap").collect())
    monkeypatch.setattr(bichrom, "MAX_CELLS", 1)
    assert sorted(bichrom.map_sites(u, t, 3).collect()) == expected


def test_windows_are_published_side_by_side(spark, tmp_path):
    """Two windows wait for one another; an error in one of them is not lost."""
    both = threading.Barrier(2)

    def publish(rows):
        both.wait(60)
        return rows.groupBy().count()

    at = lambda m: f"2024-01-01 00:{m}:00"
    spark.createDataFrame([(i, at(m)) for i, m in enumerate((10, 15, 30))], "event_id bigint, ts string").selectExpr("event_id", "timestamp(ts) AS ts").write.parquet(f"{tmp_path}/in")
    stream = lambda: spark.readStream.schema("event_id bigint, ts timestamp").parquet(f"{tmp_path}/in")
    done = windows.publish_windows(stream(), publish, "20 minutes", f"{tmp_path}/out", flush=False, late="-20 minutes")
    assert sorted(r["count"] for r in done.published.collect()) == [1, 2]
    with pytest.raises(Exception, match="no boxes"):
        windows.publish_windows(stream(), lambda rows: (_ for _ in ()).throw(RuntimeError("no boxes")), "20 minutes", f"{tmp_path}/bad", flush=True)
