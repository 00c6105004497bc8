"""Staged assignment of sites to user groups that were formed without the sites."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from spatial_anon.functions.geometry import area_with, mbr_aggregates, stretched
from spatial_anon.operators.errors import InfeasibleAnonymity
from spatial_anon.operators.partition import partition_users
from spatial_anon.operators.staging import staged

#: Groups of a cell: a run of neighbours on the curve.
CELL_BITS = 6
#: Groups and sites that meet in one task.
SHARD_BITS = 17
SITE_BITS = 14
#: Cheapest groups that a site keeps at hand, and listed groups up to which one task plays the stages.
LISTED = 16
MAX_LISTED = 2_000_000


def group_boxes(grouped: DataFrame) -> DataFrame:
    """group_id, lo, hi (ranks), size and box of each group."""
    return grouped.groupBy("group_id").agg(F.min("rank").alias("lo"), F.max("rank").alias("hi"), F.count(F.lit(1)).alias("size"), *mbr_aggregates())


def best_group(groups: DataFrame, sites: DataFrame) -> DataFrame:
    """For each site the group whose box, stretched to the site, is smallest (ties: the lower group)."""
    return cheapest_groups(groups, sites, 1).drop("place")


def _met(groups: DataFrame, sites: DataFrame, f) -> DataFrame:
    """site_id, site_rank, group_id, area that f returns for each shard of groups and part of the sites."""
    shard, part = F.shiftright(F.col("group_id") - 1, SHARD_BITS).alias("shard"), F.shiftright(F.col("rank") - 1, SITE_BITS).alias("part")
    # One row for each 2 ** SHARD_BITS groups, one for each 2 ** SITE_BITS sites.
    shards, parts = groups.select(shard).distinct(), sites.select(part).distinct()
    g = groups.select("group_id", "x0", "y0", "x1", "y1", shard).crossJoin(F.broadcast(parts))
    s = sites.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy"), F.col("rank").alias("site_rank"), part).crossJoin(F.broadcast(shards))
    return g.groupBy("shard", "part").cogroup(s.groupBy("shard", "part")).applyInPandas(f, "site_id bigint, site_rank bigint, group_id bigint, area bigint")


def cheapest_groups(groups: DataFrame, sites: DataFrame, count: int) -> DataFrame:
    """site_id, site_rank, group_id, area, place: the `count` cheapest groups of each site, ties by group.

    Shards of neighbouring groups meet parts of the sites, each pair in a task that returns the
    `count` cheapest of its groups for each of its sites; the least of these over all shards are the result.
    """
    found = _met(groups, sites, _cheapest(count, 1 << CELL_BITS))
    if count == 1:
        one = found.groupBy("site_id", "site_rank").agg(F.min(F.struct("area", "group_id")).alias("b"))
        return one.select("site_id", "site_rank", F.col("b.group_id").alias("group_id"), F.col("b.area").alias("area"), F.lit(1).alias("place"))
    place = F.row_number().over(Window.partitionBy("site_id").orderBy("area", "group_id"))
    return found.withColumn("place", place).filter(F.col("place") <= count)


def _cheapest(count: int, width: int):
    """The `count` cheapest groups of each site, by exact branch and bound over cells of `width` groups.

    For a cell with bounding box C and smallest group width w and height h, a site at axis gaps
    gx, gy from C cannot do better than (gx + w)(gy + h). The most promising cells give a bound from
    above; all cells at or below it are opened.
    """

    def run(groups: pd.DataFrame, sites: pd.DataFrame) -> pd.DataFrame:
        if not len(groups) or not len(sites):
            return pd.DataFrame({c: np.empty(0, np.int64) for c in ("site_id", "site_rank", "group_id", "area")})
        groups = groups.sort_values("group_id")
        n = len(groups)
        cells = -(-n // width)
        # The last cell is filled up with copies of the last group, which are not counted.
        at = np.minimum(np.arange(cells * width), n - 1).reshape(cells, width)
        x0, y0, x1, y1 = (groups[c].to_numpy(np.int64)[at] for c in ("x0", "y0", "x1", "y1"))
        number = groups.group_id.to_numpy()
        cx0, cy0, cx1, cy1 = x0.min(1), y0.min(1), x1.max(1), y1.max(1)
        w, h = (x1 - x0).min(1), (y1 - y0).min(1)
        seeds = min(cells, -(-count // width) + 1)

        def price(x: int, y: int, opened: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
            area = (np.maximum(x1[opened], x) - np.minimum(x0[opened], x)) * (np.maximum(y1[opened], y) - np.minimum(y0[opened], y))
            area, own = area.ravel(), (opened[:, None] * width + np.arange(width)).ravel()
            real = own < n
            return area[real], own[real]

        out = []
        for x, y in zip(sites.sx.to_numpy(np.int64), sites.sy.to_numpy(np.int64), strict=True):
            bound = (np.maximum(np.maximum(cx0 - x, x - cx1), 0) + w) * (np.maximum(np.maximum(cy0 - y, y - cy1), 0) + h)
            first = np.argpartition(bound, seeds - 1)[:seeds]
            area, own = price(x, y, first)
            if len(area) >= count:
                opened = np.flatnonzero(bound <= np.partition(area, count - 1)[count - 1])
                area, own = price(x, y, opened)
                fine = area <= np.partition(area, count - 1)[count - 1]
                area, own = area[fine], own[fine]
            elif seeds < cells:
                area, own = price(x, y, np.arange(cells))
            best = np.lexsort((own, area))[:count]
            out.append((area[best], number[own[best]]))
        times = [len(a) for a, _ in out]
        return pd.DataFrame({"site_id": np.repeat(sites.site_id.to_numpy(), times), "site_rank": np.repeat(sites.site_rank.to_numpy(), times), "group_id": np.concatenate([g for _, g in out]), "area": np.concatenate([a for a, _ in out])})

    return run


def all_pairs(groups: DataFrame, sites: DataFrame) -> DataFrame:
    """site_id, site_rank, group_id, area of every pair of site and group: a theta join for small inputs."""
    s = sites.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy"), F.col("rank").alias("site_rank"))
    return groups.crossJoin(s).select("site_id", "site_rank", "group_id", area_with(F.col("sx"), F.col("sy")).alias("area"))


def best_group_direct(groups: DataFrame, sites: DataFrame) -> DataFrame:
    """best_group by pricing every pair: a theta join whose tasks keep the least price of each site."""
    priced = _met(groups, sites, _least_of_all)
    return priced.groupBy("site_id", "site_rank").agg(F.min(F.struct("area", "group_id")).alias("b")).select("site_id", "site_rank", F.col("b.group_id").alias("group_id"), F.col("b.area").alias("area"))


def _least_of_all(groups: pd.DataFrame, sites: pd.DataFrame) -> pd.DataFrame:
    if not len(groups) or not len(sites):
        return pd.DataFrame({c: np.empty(0, np.int64) for c in ("site_id", "site_rank", "group_id", "area")})
    groups = groups.sort_values("group_id")
    ends = [(d[c].min(), d[c].max()) for d, cs in ((groups, ("x0", "y0", "x1", "y1")), (sites, ("sx", "sy"))) for c in cs]
    # Areas of the lattice fit into 32 bits.
    kind = np.uint32 if all(0 <= a and b < 1 << 16 for a, b in ends) else np.int64
    x0, y0, x1, y1 = (groups[c].to_numpy(kind) for c in ("x0", "y0", "x1", "y1"))
    best, least = np.empty(len(sites), np.int64), np.empty(len(sites), np.int64)
    for i, (x, y) in enumerate(zip(sites.sx.to_numpy(kind), sites.sy.to_numpy(kind), strict=True)):
        area = (np.maximum(x1, x) - np.minimum(x0, x)) * (np.maximum(y1, y) - np.minimum(y0, y))
        best[i] = area.argmin()  # the first: the lower group
        least[i] = area[best[i]]
    return pd.DataFrame({"site_id": sites.site_id.to_numpy(), "site_rank": sites.site_rank.to_numpy(), "group_id": groups.group_id.to_numpy()[best], "area": least})


# Multiplier and modulus of the seeded tie-break.
TIE_STEP = (48271, 2147483647)


def _breaker(tie: str, seed: int):
    """Sort key of sites that ask for a group at the same price."""
    if tie not in ("rank", "random"):
        raise ValueError("tie must be 'rank' or 'random'")
    return F.col("site_rank") if tie == "rank" else ((F.col("site_id") + seed) % 1000003 * TIE_STEP[0]) % TIE_STEP[1]


def resolve(proposals: DataFrame, tie: str = "rank", seed: int = 0) -> DataFrame:
    """For each named group the site with the smallest area; ties by rank, or by a seeded hash and then by rank."""
    return (
        proposals.groupBy("group_id")
        .agg(F.min(F.struct("area", _breaker(tie, seed).alias("t"), "site_rank", "site_id")).alias("b"))
        .select("group_id", F.col("b.site_id").alias("site_id"), F.col("b.site_rank").alias("site_rank"), F.col("b.area").alias("area"))
    )


def _played(stage: int):
    """Plays stages on the lists of the live sites until one of them needs a group beyond its list."""

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["site_rank", "place"])
        ranks, first = np.unique(pdf.site_rank.to_numpy(), return_index=True)
        ends = np.append(first[1:], len(pdf))
        group, area, tie, site = (pdf[c].to_numpy() for c in ("group_id", "area", "t", "site_id"))
        at, live, taken, rows, now = first.copy(), list(range(len(ranks))), set(), [], stage
        while live:
            for j in live:
                while at[j] < ends[j] and group[at[j]] in taken:
                    at[j] += 1
            if any(at[j] == ends[j] for j in live):
                break
            named: dict[int, tuple] = {}
            for j in live:
                i = at[j]
                offer = (area[i], tie[i], ranks[j], j)
                if group[i] not in named or offer < named[group[i]]:
                    named[group[i]] = offer
            rows += [(g, site[at[j]], r, a, now) for g, (a, _, r, j) in named.items()]
            taken.update(named)
            won = {offer[3] for offer in named.values()}
            live = [j for j in live if j not in won]
            now += 1
        return pd.DataFrame(rows, columns=["group_id", "site_id", "site_rank", "area", "stage"])

    return run


def assign_by_stage(users: DataFrame, sites: DataFrame, k: int, cost: str = "area", tie: str = "rank", seed: int = 0, grouped: DataFrame | None = None) -> DataFrame:
    """Mapping site_id, group_id, lo, hi, x0, y0, x1, y1, area, stage.

    The groups are formed once; each stage every live site names its cheapest live group, every
    named group takes its cheapest site, both retire. There must be at least as many groups as sites.

    Each site lists its cheapest groups. Where all lists are few enough, one task plays the stages on
    them until a list runs out; else each stage is a round of the cluster. Lists are then made anew
    for the sites and groups that are left.
    """
    grouped = partition_users(users, k, cost) if grouped is None else grouped
    groups = staged(group_boxes(grouped), "groups")
    live_sites = sites.select("site_id", "x", "y", "rank")
    m, g = live_sites.count(), groups.count()
    if g < m:
        raise InfeasibleAnonymity(f"{g} groups for {m} sites")
    mapped, stage, live_groups = None, 1, groups
    while m:
        if m * LISTED <= MAX_LISTED:
            listed = cheapest_groups(live_groups, live_sites, min(LISTED, g)).withColumn("t", _breaker(tie, seed))
            won = listed.groupBy(F.lit(0).alias("all")).applyInPandas(_played(stage), "group_id bigint, site_id bigint, site_rank bigint, area bigint, stage int")
        else:
            won = resolve(best_group(live_groups, live_sites), tie, seed).withColumn("stage", F.lit(stage))
        won = staged(won, "won")
        mapped = won if mapped is None else mapped.union(won)
        done = won.agg(F.count(F.lit(1)).alias("c"), F.max("stage").alias("last")).head()
        m, g, stage = m - done.c, g - done.c, done.last + 1
        if m:
            live_sites = staged(live_sites.join(won.select("site_id"), "site_id", "left_anti"), "sites")
            live_groups = live_groups.join(mapped.select("group_id"), "group_id", "left_anti")
    if mapped is None:
        mapped = users.sparkSession.createDataFrame([], "group_id bigint, site_id bigint, site_rank bigint, area bigint, stage int")
    at = sites.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy"))
    return mapped.join(groups, "group_id").join(at, "site_id").select("site_id", "group_id", "lo", "hi", *stretched(F.col("sx"), F.col("sy")), "area", "stage")


def stages(mapping: DataFrame) -> DataFrame:
    return mapping.groupBy("stage").agg(F.count(F.lit(1)).alias("sites"), F.sum("area").alias("area"))
