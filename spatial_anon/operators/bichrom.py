"""Ordered clustering of users and sites together.

Indexed by slack: site j (curve order, from 1) takes the window of K users that starts at rank
(j-1)K + 1 + w, where w users were skipped so far, 0 <= w <= n - mK. Then every column of costs is a
vector of the same length and a column follows from the one before by one addition and one running
minimum. A bit for each cell marks where the minimum improves; walking the bits backwards gives the
solution.

The default keeps of each column only what an optimal solution can use: slacks from which a known
solution cannot be reached any more are dropped on the left, and right of a site's place windows are
looked at only where a bound allows them to cost less. The result is that of the whole matrix.
"""

from __future__ import annotations

import math
from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spatial_anon.functions.geometry import area_with, running_min, stretched, window_mbr
from spatial_anon.operators.errors import InfeasibleAnonymity

#: Cells of one shard at most where all are tabulated; a shard is one task.
MAX_CELLS = 4_000_000_000
#: Windows of a cell, and cells of a larger one, whose prices are bounded together.
CELL = 256
CELLS = 16
#: Slacks on either side of a site's place on the curve that are looked at first.
REACH = 1024


def start_range(sites: DataFrame, n: int, m: int, k: int) -> DataFrame:
    """Lowest and highest start rank of each site's window."""
    j = F.col("rank")
    return sites.select("site_id", "rank", ((j - 1) * k + 1).alias("lo"), (F.lit(n + 1) - (F.lit(m) - j + 1) * k).alias("hi"))


def count_cells(sites: DataFrame, n: int, m: int, k: int) -> DataFrame:
    """column_cells, cells: start ranks of a site's window, and of all sites: what the cost matrix holds, without solving it."""
    if n < k * m:
        raise InfeasibleAnonymity(f"{n} users for {m} sites of {k}")
    every = start_range(sites, n, m, k).agg(F.coalesce(F.sum(F.col("hi") - F.col("lo") + 1), F.lit(0)).alias("cells"))
    return every.select(F.lit(n + 1 - m * k).cast("bigint").alias("column_cells"), "cells")


def _windows(v: np.ndarray, k: int, least: bool) -> np.ndarray:
    """Extreme of every K consecutive values, by doubling."""
    f, out, have = (np.minimum if least else np.maximum), v, 1
    while have < k:
        step = min(have, k - have)
        out = f(out[:-step], out[step:])
        have += step
    return out


def solve(ux, uy, uh, sx, sy, sh, k: int, cost: str = "area", memory: str = "bitmap", seen: Callable[[int, np.ndarray], None] | None = None) -> tuple[np.ndarray, float, int]:
    """Slack of every site in a cheapest ordered clustering, its cost, and the cells tabulated.

    memory: 'bitmap' keeps one bit for each cell, 'full' all columns, 'checkpoint' every sqrt(m)-th
    column and computes the others again on the way back. seen is called with each column's number
    and costs.
    """
    n, m = len(ux), len(sx)
    if n < k * m:
        raise InfeasibleAnonymity(f"{n} users for {m} sites of {k}")
    slack = n - k * m
    if not m:
        return np.empty(0, np.int64), 0.0, 0
    if cost == "area":
        x0, x1, y0, y1 = (_windows(v.astype(float), k, least) for v, least in ((ux, True), (ux, False), (uy, True), (uy, False)))
    elif cost == "extent":
        first, last = uh[: n - k + 1].astype(float), uh[k - 1 :].astype(float)
    else:
        raise ValueError("cost must be 'area' or 'extent'")

    def raw(j: int, column: np.ndarray) -> np.ndarray:
        at = slice(j * k, j * k + slack + 1)
        if cost == "area":
            price = (np.maximum(x1[at], sx[j]) - np.minimum(x0[at], sx[j])) * (np.maximum(y1[at], sy[j]) - np.minimum(y0[at], sy[j]))
        else:
            price = np.maximum(last[at], sh[j]) - np.minimum(first[at], sh[j])
        return column + price

    def improved(values: np.ndarray, least: np.ndarray) -> np.ndarray:
        out = np.ones(len(values), bool)
        out[1:] = values[1:] < least[:-1]
        return out

    column = np.zeros(slack + 1)
    bits, columns = [], {0: column}
    every = max(1, math.isqrt(m))
    for j in range(m):
        values = raw(j, column)
        column = np.minimum.accumulate(values)
        if seen:
            seen(j + 1, column)
        if memory == "bitmap":
            bits.append(np.packbits(improved(values, column)))
        elif memory == "full" or (j + 1) % every == 0:
            columns[j + 1] = column
    best = float(column[-1])
    out, w = np.zeros(m, np.int64), slack
    again: dict[int, np.ndarray] = {}
    for j in reversed(range(m)):
        if memory == "bitmap":
            mark = np.unpackbits(bits[j], count=slack + 1)[: w + 1]
        else:
            if j not in columns and j not in again:
                start = j - j % every
                again, c = {}, columns[start]
                for i in range(start, j):
                    c = np.minimum.accumulate(raw(i, c))
                    again[i + 1] = c
            values = raw(j, columns[j] if j in columns else again[j])
            mark = improved(values, np.minimum.accumulate(values))[: w + 1]
        w = int(np.flatnonzero(mark)[-1])
        out[j] = w
    return out, best, (slack + 1) * m


class _Windows:
    """Windows of K users by start, as a range on each axis; prices are products of the stretched ranges."""

    def __init__(self, axes: list[tuple[np.ndarray, np.ndarray]]):
        self.axes, self.n = axes, len(axes[0][0])
        one = [(low, high, high - low) for low, high in axes]
        self.cells = self._bounded(one, CELL)
        self.large = self._bounded(self.cells, CELLS)

    @staticmethod
    def _bounded(axes, width: int):
        at = np.arange(0, len(axes[0][0]), width)
        return [tuple(f.reduceat(v, at).astype(float) for f, v in zip((np.minimum, np.maximum, np.minimum), axis, strict=True)) for axis in axes]

    def price(self, at, point: tuple) -> np.ndarray:
        out = 1.0
        for (low, high), p in zip(self.axes, point, strict=True):
            out = out * (np.maximum(high[at], p) - np.minimum(low[at], p))
        return out

    @staticmethod
    def _bound(cells, at, point: tuple) -> np.ndarray:
        out = 1.0
        for (low, high, least), p in zip(cells, point, strict=True):
            out = out * (np.maximum(np.maximum(low[at] - p, p - high[at]), 0) + least[at])
        return out

    def below(self, point: tuple, limit: float, first: int = 0) -> tuple[np.ndarray, np.ndarray]:
        """Cells from `first` on that may hold a price under the limit, and their bounds."""
        large = np.arange(first // CELLS, len(self.large[0][0]))
        large = large[self._bound(self.large, slice(first // CELLS, None), point) < limit]
        at = (large[:, None] * CELLS + np.arange(CELLS)).ravel()
        at = at[(at >= first) & (at < len(self.cells[0][0]))]
        bound = self._bound(self.cells, at, point)
        return at[bound < limit], bound[bound < limit]

    def starts(self, cells: np.ndarray) -> np.ndarray:
        at = (cells[:, None] * CELL + np.arange(CELL)).ravel()
        return at[at < self.n]

    def least(self, point: tuple, near: slice) -> float:
        """The least price of all windows; near: some that are tried first."""
        best = self.price(near, point).min()
        cells, bound = self.below(point, best)
        if len(cells) > 64:
            some = np.argpartition(bound, 16)[:16]
            best = min(best, self.price(self.starts(cells[some]), point).min())
            cells = cells[bound < best]
        return min(best, self.price(self.starts(cells), point).min()) if len(cells) else best


def solve_pruned(ux, uy, uh, sx, sy, sh, k: int, cost: str = "area") -> tuple[np.ndarray, float, int]:
    """What solve returns, ties alike; cells are those of the whole matrix.

    A narrow band around the sites' places gives a solution of cost U. A slack of site j is dropped
    if the least cost of the sites up to j there, and the least price of each later site by itself,
    exceed U: no optimal solution passes it. From the last slack at which a column falls on it is
    constant, so that further right a window counts only if its price is less than what the column
    has gained by the site; bounds of cells of windows tell where that may be.
    """
    n, m = len(ux), len(sx)
    if n < k * m:
        raise InfeasibleAnonymity(f"{n} users for {m} sites of {k}")
    slack = n - k * m
    if not m:
        return np.empty(0, np.int64), 0.0, 0
    if cost == "area":
        kind = np.int32 if all(0 <= v.min() and v.max() < 1 << 30 for v in (ux, uy, sx, sy)) else np.int64
        axes = [(_windows(v.astype(kind), k, True), _windows(v.astype(kind), k, False)) for v in (ux, uy)]
        points = list(zip(sx.tolist(), sy.tolist(), strict=True))
    elif cost == "extent":
        axes = [(uh[: n - k + 1].astype(np.int64), uh[k - 1 :].astype(np.int64))]
        points = [(h,) for h in sh.tolist()]
    else:
        raise ValueError("cost must be 'area' or 'extent'")
    windows = _Windows(axes)
    place = np.maximum.accumulate(np.clip(np.searchsorted(uh, sh) - np.arange(m) * k - k // 2, 0, slack))
    low, high = np.maximum(place - REACH, 0), np.minimum(place + REACH, slack)

    def grown(column: np.ndarray, start: int, first: int, last: int) -> np.ndarray:
        """A column that starts at slack `start`, from first >= start to last; it is constant after its end."""
        out = np.full(last - first + 1, column[-1])
        own = column[first - start : last - start + 1]
        out[: len(own)] = own
        return out

    # The narrow band.
    column, start = np.zeros(1), 0
    for j in range(m):
        first, last = int(low[j]), int(high[j])
        column = np.minimum.accumulate(grown(column, start, first, last) + windows.price(slice(first + j * k, last + j * k + 1), points[j]))
        start = first
    known = float(column[-1])
    # What the sites after each one cost at least.
    after = np.array([windows.least(points[j], slice(int(low[j]) + j * k, int(high[j]) + j * k + 1)) for j in range(m)])
    after = np.append(np.cumsum(after[::-1])[::-1][1:], 0.0)

    # The column is held from slack `start` on; falls: slacks beyond its end at which it falls, and to what.
    column, start = np.zeros(1), 0
    falls, to = np.empty(0, np.int64), np.empty(0)
    kept = []
    for j in range(m):
        # A flat end of the column says nothing; what is looked at reaches around the site's place.
        end = start + int(np.searchsorted(-column, -column[-1]))
        last = int(max(end, high[j]))
        before = grown(column, start, start, last)
        for w, value in zip(falls[falls <= last].tolist(), to[falls <= last].tolist(), strict=True):
            before[w - start :] = value
        lowest = to[-1] if len(to) else before[-1]
        more, to = falls[falls > last], to[falls > last]
        values = before + windows.price(slice(start + j * k, last + j * k + 1), points[j])
        column = np.minimum.accumulate(values)
        improved = np.ones(len(values), bool)
        improved[1:] = values[1:] < column[:-1]
        at = np.empty(0, np.int64)
        if last < slack:
            at = windows.starts(windows.below(points[j], column[-1] - lowest, (last + 1 + j * k) // CELL)[0]) - j * k
            at = at[(at > last) & (at <= slack)]
        falls_now, to_now = np.empty(0, np.int64), np.empty(0)
        if len(at):
            step = np.searchsorted(more, at, "right")
            further = np.append(before[-1], to)[step] + windows.price(at + j * k, points[j])
            best = np.minimum.accumulate(np.append(column[-1], further))
            new = further < best[:-1]
            falls_now, to_now = at[new], further[new]
        falls, to = falls_now, to_now
        kept.append((start, np.packbits(improved), falls))
        drop = min(int(np.searchsorted(-column, -(known - after[j]))), len(column) - 1)
        column, start = column[drop:], start + drop
    best = float(to[-1]) if len(to) else float(column[-1])
    out, w = np.zeros(m, np.int64), slack
    for j in reversed(range(m)):
        start, bits, falls = kept[j]
        beyond = int(np.searchsorted(falls, w, "right"))
        w = int(falls[beyond - 1]) if beyond else start + int(np.flatnonzero(np.unpackbits(bits)[: w - start + 1])[-1])
        out[j] = w
    return out, best, (slack + 1) * m


def _shard_solver(k: int, cost: str, memory: str):
    def run(key, users: pd.DataFrame, sites: pd.DataFrame) -> pd.DataFrame:
        sites = sites.rename(columns=lambda c: c.removeprefix("s_"))
        users, sites = users.sort_values("rank"), sites.sort_values("rank")
        if not len(sites):
            return pd.DataFrame({c: [] for c in ("site_id", "lo", "hi", "shard", "cells")})
        if memory != "pruned" and (len(users) + 1 - len(sites) * k) * len(sites) > MAX_CELLS:
            raise MemoryError(f"shard {key[0]}: {len(users)} users by {len(sites)} sites; use more shards")
        column = lambda d, c: d[c].to_numpy()
        given = *(column(users, c) for c in "xyh"), *(column(sites, c) for c in "xyh"), k, cost
        w, _, cells = solve_pruned(*given) if memory == "pruned" else solve(*given, memory)
        at = np.arange(len(sites)) * k + w
        ranks = column(users, "rank")
        return pd.DataFrame({"site_id": column(sites, "site_id"), "lo": ranks[at], "hi": ranks[at + k - 1], "shard": int(key[0]), "cells": cells})

    return run


def cost_columns(users: DataFrame, sites: DataFrame, k: int, cost: str = "area") -> DataFrame:
    """j, cells, low, high, total of each column of the cost matrix, from one task."""

    def run(key, u: pd.DataFrame, s: pd.DataFrame) -> pd.DataFrame:
        s = s.rename(columns=lambda c: c.removeprefix("s_")).sort_values("rank")
        u, rows = u.sort_values("rank"), []
        column = lambda d, c: d[c].to_numpy()
        solve(*(column(u, c) for c in "xyh"), *(column(s, c) for c in "xyh"), k, cost, seen=lambda j, c: rows.append((j, len(c), int(c[-1]), int(c[0]), int(c.sum()))))
        return pd.DataFrame(rows, columns=["j", "cells", "low", "high", "total"])

    one = F.lit(0).alias("all")
    s = sites.select(one, *[F.col(c).alias(f"s_{c}") for c in ("rank", "x", "y", "h")])
    return users.select(one, "rank", "x", "y", "h").groupBy("all").cogroup(s.groupBy("all")).applyInPandas(run, "j bigint, cells bigint, low bigint, high bigint, total bigint")


def _boxes(users: DataFrame, sites: DataFrame, intervals: DataFrame) -> DataFrame:
    """Box and area of each site with the users of its rank interval, by an equi-join on ranks."""
    members = intervals.select("site_id", F.explode(F.sequence("lo", "hi")).alias("rank")).join(users.select("rank", "x", "y"), "rank")
    box = members.groupBy("site_id").agg(F.min("x").alias("x0"), F.min("y").alias("y0"), F.max("x").alias("x1"), F.max("y").alias("y1"))
    at = sites.select("site_id", F.col("x").alias("sx"), F.col("y").alias("sy"), F.col("rank").alias("group_id"))
    joined = intervals.join(box, "site_id").join(at, "site_id")
    return joined.select("site_id", "group_id", "lo", "hi", *stretched(F.col("sx"), F.col("sy")), area_with(F.col("sx"), F.col("sy")).alias("area"), F.lit(1).alias("stage"), "shard", "cells")


def map_sites(users: DataFrame, sites: DataFrame, k: int, cost: str = "area", memory: str = "pruned") -> DataFrame:
    """Mapping by the global optimum over ordered, disjoint windows of exactly K users: one shard."""
    n, m = users.count(), sites.count()
    if k < 1:
        raise ValueError("K must be at least 1")
    if n < k * m:
        raise InfeasibleAnonymity(f"{n} users for {m} sites of {k}")
    return _solve(users.withColumn("shard", F.lit(0)), sites.withColumn("shard", F.lit(0)), users, sites, k, cost, memory)


def _solve(u: DataFrame, s: DataFrame, users: DataFrame, sites: DataFrame, k: int, cost: str, memory: str) -> DataFrame:
    found = (
        u.select("shard", "rank", "x", "y", "h")
        .groupBy("shard")
        # Fresh names: users and sites may stem from one table.
        .cogroup(s.select(*[F.col(c).alias(f"s_{c}") for c in ("shard", "site_id", "rank", "x", "y", "h")]).groupBy("s_shard"))
        .applyInPandas(_shard_solver(k, cost, memory), "site_id bigint, lo bigint, hi bigint, shard int, cells bigint")
    )
    return _boxes(users, sites, found)


def shard_cuts(site_cells: list[tuple[int, int, int]], k: int, shards: int) -> list[int]:
    """Cell numbers that end a shard: (cell, users, sites) ascending; every shard holds users >= K sites."""
    total = sum(s for _, _, s in site_cells)
    cuts, u, s, done = [], 0, 0, 0
    left_u, left_s = sum(x for _, x, _ in site_cells), total
    for cell, users, sites in site_cells:
        u, s = u + users, s + sites
        left_u, left_s = left_u - users, left_s - sites
        if len(cuts) < shards - 1 and done + s >= total * (len(cuts) + 1) / shards and u >= k * s and left_u >= k * left_s:
            cuts.append(cell)
            done, u, s = done + s, 0, 0
    return cuts


def map_sites_sharded(users: DataFrame, sites: DataFrame, k: int, shards: int, cost: str = "area", memory: str = "pruned", cell_bits: int = 20) -> DataFrame:
    """Mapping by solving stretches of the curve one by one, in parallel tasks.

    The curve is cut where users suffice on both sides, at cell borders; a stretch that starves is
    merged with the next. Not the global optimum: compare its cost with measures.lower_bound.
    """
    n, m = users.count(), sites.count()
    if n < k * m:
        raise InfeasibleAnonymity(f"{n} users for {m} sites of {k}")
    cell = F.shiftright("h", cell_bits)
    per = users.select(cell.alias("cell"), F.lit(1).alias("u"), F.lit(0).alias("s")).union(sites.select(cell.alias("cell"), F.lit(0), F.lit(1)))
    rows = per.groupBy("cell").agg(F.sum("u").alias("u"), F.sum("s").alias("s")).orderBy("cell").collect()  # at most 2^(2*order-cell_bits) cells
    cuts = shard_cuts([(r.cell, r.u, r.s) for r in rows], k, shards)
    number = F.lit(0)
    for c in cuts:
        number = number + (cell > c).cast("int")
    return _solve(users.withColumn("shard", number), sites.withColumn("shard", number), users, sites, k, cost, memory)


def window_prices(users: DataFrame, sites: DataFrame, n: int, m: int, k: int, cost: str = "area") -> DataFrame:
    """j, site_id, w, price: every cell of the cost matrix before accumulation (SQL engine)."""
    windows = window_mbr(users, k).withColumnRenamed("rank", "start")
    # Each site meets the windows themselves: a sequence of all slacks would be one value of the plan.
    at = F.broadcast(sites.select("site_id", F.col("rank").alias("j"), F.col("x").alias("sx"), F.col("y").alias("sy"), F.col("h").alias("sh")))
    cells = windows.crossJoin(at).withColumn("w", F.col("start") - (F.col("j") - 1) * k - 1).filter(F.col("w").between(0, n - m * k))
    price = area_with(F.col("sx"), F.col("sy")) if cost == "area" else F.greatest("hi_h", "sh") - F.least("lo_h", "sh")
    return cells.select("j", "site_id", F.col("w").cast("bigint").alias("w"), price.alias("price"))


def first_column(users: DataFrame, sites: DataFrame, n: int, m: int, k: int) -> DataFrame:
    """w, cost of the first site: the running minimum of its window prices."""
    p = window_prices(users, sites.filter("rank = 1"), n, m, k)
    return running_min(p, "w", "price", "cost").select("w", "cost")


def next_column(column: DataFrame, priced: DataFrame, j: int) -> DataFrame:
    """Column j from column j-1 (w, cost): join on equal slack, add, running minimum."""
    raw = column.join(priced.filter(F.col("j") == j).select("w", "price"), "w").withColumn("raw", F.col("cost") + F.col("price"))
    return running_min(raw.drop("cost"), "w", "raw", "cost").select("w", "cost")
