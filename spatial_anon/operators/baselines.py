"""Baselines: nearest users, a set-cover style heuristic, and single-user cloaking."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spatial_anon.functions.geometry import area_with, mbr_aggregates, stretched
from spatial_anon.operators.errors import InfeasibleAnonymity
from spatial_anon.operators.staging import staged

# Multiplier and modulus of the seeded site order.
ORDER_STEP = (48271, 2147483647)


def site_order(sites: DataFrame, order: str = "random", seed: int = 1) -> DataFrame:
    """sites with a sort key `turn`: by id ('given'), by curve ('curve'), or by a seeded hash ('random')."""
    keys = {"given": F.col("site_id"), "curve": F.col("rank"), "random": ((F.col("site_id") + seed) % 1000003 * ORDER_STEP[0]) % ORDER_STEP[1]}
    if order not in keys:
        raise ValueError("order must be 'given', 'curve' or 'random'")
    return sites.withColumn("turn", keys[order].cast("bigint"))


#: Low bits of the ranks that a task of the search for nearest users takes, and sites routed at once.
SHARD_BITS = 13
ROUTED = 256


def nearest(sites: DataFrame, users: DataFrame, count: int, index: bool = True) -> DataFrame:
    """site_id, place, user_rank, d2: the `count` nearest users of each site (ties by rank).

    With the index, users are dealt to shards of neighbouring ranks. A first shard tells a distance
    within which each site has enough users; then a site meets the shards whose box is no farther,
    and their tasks return its nearest users within that distance. Without, every pair is priced.
    """
    s = sites.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy"))
    u = users.select(F.col("rank").alias("user_rank"), F.col("x").alias("ux"), F.col("y").alias("uy"))
    d2 = (F.pow(F.col("ux") - F.col("sx"), 2) + F.pow(F.col("uy") - F.col("sy"), 2)).cast("bigint").alias("d2")
    place = F.row_number().over(Window.partitionBy("site_id").orderBy("d2", "user_rank"))
    if not index:
        return u.join(F.broadcast(s)).select("site_id", "user_rank", d2).withColumn("place", place).filter(F.col("place") <= count).select("site_id", "place", "user_rank", "d2")
    dealt = u.withColumn("shard", F.shiftright(F.col("user_rank") - 1, SHARD_BITS))
    # One row for each 2 ** SHARD_BITS users.
    boxes = dealt.groupBy("shard").agg(F.min("ux").alias("x0"), F.min("uy").alias("y0"), F.max("ux").alias("x1"), F.max("uy").alias("y1"), F.count(F.lit(1)).alias("c")).orderBy("shard").toPandas()
    if not len(boxes):
        return users.sparkSession.createDataFrame([], "site_id bigint, place int, user_rank bigint, d2 bigint")
    held = users.sparkSession.sparkContext.broadcast({c: boxes[c].to_numpy(np.int64) for c in boxes.columns})

    def met(routed: DataFrame) -> DataFrame:
        """Nearest users of the sites in the shards that they were sent to."""
        return dealt.groupBy("shard").cogroup(routed.groupBy("shard")).applyInPandas(_nearest_in_shard(count), "site_id bigint, sx int, sy int, user_rank bigint, d2 bigint")

    first = s.mapInPandas(_first_shard(held, count), "site_id bigint, sx int, sy int, shard bigint, bound bigint")
    first = staged(first, "routes")
    home = met(first.filter("shard IS NOT NULL")).groupBy("site_id", "sx", "sy").agg(F.max("d2").alias("bound"))
    bounds = home.union(first.filter("shard IS NULL").select("site_id", "sx", "sy", "bound"))
    routed = bounds.mapInPandas(_shards_within(held), "site_id bigint, sx int, sy int, shard bigint, bound bigint")
    found = met(routed).select("site_id", "user_rank", "d2").withColumn("place", place).filter(F.col("place") <= count)
    return staged(found.select("site_id", "place", "user_rank", "d2"), "near")


def _gaps(pdf: pd.DataFrame, boxes: dict[str, np.ndarray], far: bool) -> np.ndarray:
    """Squared distance of each site from the nearest point of each box, or from its farthest corner."""
    total = 0
    for c in "xy":
        at, low, high = pdf[f"s{c}"].to_numpy(np.int64)[:, None], boxes[f"{c}0"], boxes[f"{c}1"]
        gap = np.maximum(np.abs(at - low), np.abs(at - high)) if far else np.maximum(np.maximum(low - at, at - high), 0)
        total = total + gap * gap
    return total


def _first_shard(held, count: int):
    """For each site the shard of enough users whose farthest corner is nearest; if none has enough, no shard but a bound."""

    def run(batches):
        boxes = held.value
        whole = boxes["c"] >= count
        for batch in batches:
            for at in range(0, len(batch), ROUTED):
                pdf = batch.iloc[at : at + ROUTED]
                far = _gaps(pdf, boxes, True)
                if whole.any():
                    shard = boxes["shard"][whole][far[:, whole].argmin(1)]
                    yield pdf.assign(shard=pd.array(shard, "Int64"), bound=pd.array([None] * len(pdf), "Int64"))
                else:
                    order = np.argsort(far, 1, kind="stable")
                    reached = boxes["c"][order].cumsum(1) >= count
                    last = np.where(reached.any(1), reached.argmax(1), far.shape[1] - 1)
                    bound = np.take_along_axis(far, order, 1)[np.arange(len(pdf)), last]
                    yield pdf.assign(shard=pd.array([None] * len(pdf), "Int64"), bound=pd.array(bound, "Int64"))

    return run


def _shards_within(held):
    """A row for each shard whose box is no farther from a site than its bound."""

    def run(batches):
        boxes = held.value
        for batch in batches:
            for at in range(0, len(batch), ROUTED):
                pdf = batch.iloc[at : at + ROUTED]
                site, shard = np.nonzero(_gaps(pdf, boxes, False) <= pdf.bound.to_numpy(np.int64)[:, None])
                yield pdf.iloc[site].assign(shard=boxes["shard"][shard])[["site_id", "sx", "sy", "shard", "bound"]]

    return run


def _nearest_in_shard(count: int):
    def run(users: pd.DataFrame, sites: pd.DataFrame) -> pd.DataFrame:
        none = pd.DataFrame({c: np.empty(0, np.int64) for c in ("site_id", "sx", "sy", "user_rank", "d2")})
        if not len(users) or not len(sites):
            return none
        ux, uy, rank = (users[c].to_numpy(np.int64) for c in ("ux", "uy", "user_rank"))
        bound = sites.bound.fillna(1 << 62).to_numpy(np.int64)
        parts = []
        for x, y, b in zip(sites.sx.to_numpy(np.int64), sites.sy.to_numpy(np.int64), bound, strict=True):
            d2 = (ux - x) ** 2 + (uy - y) ** 2
            if len(d2) > count:
                b = min(b, np.partition(d2, count - 1)[count - 1])
            near = np.flatnonzero(d2 <= b)
            best = near[np.lexsort((rank[near], d2[near]))[:count]]
            parts.append((rank[best], d2[best]))
        times = [len(r) for r, _ in parts]
        own = {c: np.repeat(sites[c].to_numpy(), times) for c in ("site_id", "sx", "sy")}
        return pd.DataFrame(own | {"user_rank": np.concatenate([r for r, _ in parts]), "d2": np.concatenate([d for _, d in parts])})

    return run


def _greedy(k: int):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["turn", "site_id", "place"])
        taken: set[int] = set()
        rows = []
        for site, own in pdf.groupby(["turn", "site_id"], sort=False):
            free = [r for r in own.user_rank if r not in taken][:k]
            taken.update(free)
            rows += [(site[1], r, len(free) == k) for r in free] or [(site[1], -1, False)]
        return pd.DataFrame(rows, columns=["site_id", "user_rank", "full"])

    return run


def nearest_users(users: DataFrame, sites: DataFrame, k: int, order: str = "random", seed: int = 1, index: bool = True, lists: DataFrame | None = None) -> DataFrame:
    """Members (site_id, rank) where each site in turn takes its K nearest remaining users.

    The candidate lists are found in parallel; taking turns needs only those lists, m * C rows of
    two numbers. A list that runs out before K users are free is found again with more users.
    lists: the first_lists of the same users and sites, which serve all orders.
    """
    n, m = users.count(), sites.count()
    if n < k * m:
        raise InfeasibleAnonymity(f"{n} users for {m} sites of {k}")
    turns = site_order(sites, order, seed).select("site_id", "turn")
    lists = first_lists(users, sites, k, index) if lists is None else lists
    count = min(n, FIRST * k)
    while True:
        dealt = lists.join(F.broadcast(turns), "site_id")
        got = staged(dealt.groupBy(F.lit(0).alias("all")).applyInPandas(_greedy(k), "site_id bigint, user_rank bigint, full boolean"), "turns")
        short = got.filter("NOT full").select("site_id").distinct()
        if not short.limit(1).count():
            return got.filter("user_rank > 0").select("site_id", F.col("user_rank").alias("rank"))
        count = min(n, 4 * count)
        longer = nearest(sites.join(F.broadcast(short), "site_id", "left_semi"), users, count, index=index)
        lists = lists.join(F.broadcast(short), "site_id", "left_anti").union(longer)


#: Users on the first list of a site, as a multiple of K.
FIRST = 4


def first_lists(users: DataFrame, sites: DataFrame, k: int, index: bool = True) -> DataFrame:
    return nearest(sites, users, FIRST * k, index=index)


def nearest_users_rounds(users: DataFrame, sites: DataFrame, k: int, order: str = "random", seed: int = 1, rounds: int = 50) -> DataFrame:
    """nearest_users by deferred acceptance: sites propose to their next users, a user keeps the first in turn.

    All sites rank users by distance and all users rank sites by turn, so the stable matching is
    unique and equals the serial result. After `rounds` rounds the rest is left to nearest_users.
    """
    turns = site_order(sites, order, seed).select("site_id", "turn")
    lists = staged(nearest(sites, users, min(users.count(), 8 * k)).join(F.broadcast(turns), "site_id"), "lists")
    refused = None
    for _ in range(rounds):
        live = lists if refused is None else lists.join(refused, ["site_id", "user_rank"], "left_anti")
        ask = live.withColumn("p", F.row_number().over(Window.partitionBy("site_id").orderBy("place"))).filter(F.col("p") <= k)
        first = F.row_number().over(Window.partitionBy("user_rank").orderBy("turn", "site_id"))
        answered = staged(ask.withColumn("t", first).select("site_id", "user_rank", "t"), "answers")
        no = answered.filter("t > 1").select("site_id", "user_rank")
        if not no.limit(1).count():
            if answered.groupBy("site_id").count().filter(F.col("count") < k).limit(1).count() or answered.select("site_id").distinct().count() < sites.count():
                break
            return answered.select("site_id", F.col("user_rank").alias("rank"))
        refused = staged(no if refused is None else refused.union(no), "refused")
    return nearest_users(users, sites, k, order, seed)


def _cover(k: int, index: bool):
    def run(users: pd.DataFrame, sites: pd.DataFrame) -> pd.DataFrame:
        sites = sites.rename(columns=lambda c: c.removeprefix("s_"))
        users, sites = users.sort_values("rank"), sites.sort_values("rank")
        ux, uy, ranks = (users[c].to_numpy() for c in ("x", "y", "rank"))
        live = np.ones(len(ux), bool)
        near_x, near_y = np.argsort(ux, kind="stable"), np.argsort(uy, kind="stable")

        def cheapest(x: int, y: int) -> tuple[int, np.ndarray]:
            pool = np.arange(len(ux))
            if index:
                # Cheap pairs lie in a narrow strip: the price is at least (width of the strip)^2 outside both.
                strip = 64
                while True:
                    a, b = np.searchsorted(ux[near_x], [x - strip, x + strip + 1])
                    c, d = np.searchsorted(uy[near_y], [y - strip, y + strip + 1])
                    pool = np.union1d(near_x[a:b], near_y[c:d])
                    pool = pool[live[pool]]
                    price = np.abs(ux[pool] - x) * np.abs(uy[pool] - y)
                    if len(pool) >= k and np.partition(price, k - 1)[k - 1] < strip * strip or strip > 1 << 17:
                        break
                    strip *= 2
            pool = pool[live[pool]]
            price = np.abs(ux[pool] - x) * np.abs(uy[pool] - y)
            best = pool[np.lexsort((ranks[pool], price))[:k]]
            return int((np.abs(ux[best] - x) * np.abs(uy[best] - y)).sum()), best

        offers = {r.rank: (*cheapest(r.x, r.y), r.site_id, r.x, r.y) for r in sites.itertuples()}
        rows, turn = [], 0
        while offers:
            rank = min(offers, key=lambda s: (offers[s][0], s))
            _, best, site, *_ = offers.pop(rank)
            turn += 1
            rows += [(site, ranks[i], turn) for i in best]
            live[best] = False
            gone = set(best.tolist())
            for s, (_, b, i, x, y) in list(offers.items()):
                if not gone.isdisjoint(b.tolist()):
                    offers[s] = (*cheapest(x, y), i, x, y)
        return pd.DataFrame(rows, columns=["site_id", "rank", "turn"])

    return run


def pairwise_cover(users: DataFrame, sites: DataFrame, k: int, index: bool = False) -> DataFrame:
    """Members (site_id, rank, turn) of the set-cover style heuristic. Experimental: a reconstruction.

    A pair of site and user costs the area of the box that they span. Again and again the site whose
    K cheapest live users cost least is fixed and its users retire. Serial by nature and quadratic:
    for small inputs, one task.
    """
    if users.count() < k * sites.count():
        raise InfeasibleAnonymity("too few users")
    one = F.lit(0).alias("all")
    u, s = users.select(one, F.col("x").cast("bigint").alias("x"), F.col("y").cast("bigint").alias("y"), "rank"), sites.select(one, F.col("site_id").alias("s_site_id"), F.col("x").cast("bigint").alias("s_x"), F.col("y").cast("bigint").alias("s_y"), F.col("rank").alias("s_rank"))
    return u.groupBy("all").cogroup(s.groupBy("all")).applyInPandas(_cover(k, index), "site_id bigint, rank bigint, turn int")


def member_boxes(members: DataFrame, users: DataFrame, sites: DataFrame) -> DataFrame:
    """site_id, box and area of each site with its members."""
    at = sites.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy"))
    box = members.join(users.select("rank", "x", "y"), "rank").groupBy("site_id").agg(*mbr_aggregates(), F.count(F.lit(1)).alias("size"))
    return box.join(at, "site_id").select("site_id", "size", *stretched(F.col("sx"), F.col("sy")), area_with(F.col("sx"), F.col("sy")).alias("area"))


def cloak_one(users: DataFrame, user_id: int, k: int) -> DataFrame:
    """Region of one querying user: the box of its bucket of K consecutive ranks (the last takes the remainder)."""
    n = users.count()
    if n < k:
        raise InfeasibleAnonymity(f"{n} users for K = {k}")
    bucket = F.least(F.floor((F.col("rank") - 1) / k), F.lit(n // k - 1)).alias("bucket")
    boxes = users.select(bucket, "x", "y").groupBy("bucket").agg(*mbr_aggregates(), F.count(F.lit(1)).alias("size"))
    return users.filter(F.col("user_id") == user_id).select("user_id", bucket).join(boxes, "bucket")
