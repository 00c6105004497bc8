"""Optimal partition of the user sequence into groups of K to 2K-1 consecutive users.

Short sequences run the prefix recurrence in one task. Long ones are cut into blocks: a block's
transfer table (users uncovered at entry -> least cost for each count uncovered at exit) is
computed for all blocks at once, tables compose by min-plus products in a tree, and each block then
replays the plain recurrence from its true entry costs, so that the result is the sequential one.
The blocks of a task advance side by side in one array.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spatial_anon.operators.errors import InfeasibleAnonymity
from spatial_anon.operators.ranks import with_rank
from spatial_anon.operators.staging import staged

#: Users up to which the recurrence runs as it is.
WHOLE = 1 << 15
#: Users of a block, and blocks of a task.
BLOCK = 1 << 12
BUNDLE = 8
#: Tables that are composed at once; so many reach the driver at most.
FAN = 256


def prices(x: np.ndarray, y: np.ndarray, h: np.ndarray, k: int, cost: str) -> np.ndarray:
    """Row g-K: price of the group of g users that ends at each position; inf where it does not fit."""
    n = len(x)
    out = np.full((k, n), np.inf)
    lo_x, hi_x, lo_y, hi_y = (v.astype(float) for v in (x, x, y, y))
    if cost not in ("area", "extent"):
        raise ValueError("cost must be 'area' or 'extent'")
    for g in range(1, 2 * k):
        if g > n:
            break
        if cost == "area" and g > 1:  # grow each window by one user to the left
            m = g - 1
            lo_x = np.minimum(lo_x[1:], x[:-m]) if m else lo_x
            hi_x = np.maximum(hi_x[1:], x[:-m])
            lo_y = np.minimum(lo_y[1:], y[:-m])
            hi_y = np.maximum(hi_y[1:], y[:-m])
        if g >= k:
            out[g - k, g - 1 :] = (hi_x - lo_x) * (hi_y - lo_y) if cost == "area" else np.abs(h[g - 1 :] - h[: n - g + 1])
    return out


def prefix_costs(price: np.ndarray, k: int, entry: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Least costs of prefixes, the size of their last group, and where their first group starts, for blocks side by side.

    price[e, g - K, b]: price of the group of g users that ends with user e + 1 of block b.
    entry[u, b, s]: cost of starting block b with u users before it uncovered, in scenario s. In the
    results row H + e stands for e covered users, H = 2K - 2 users before a block may be uncovered.
    Sizes and starts belong to the first scenario. Ties take the smallest group.
    """
    n, _, blocks = price.shape
    before = 2 * k - 2
    best = np.full((before + n + 1, blocks, entry.shape[2]), np.inf)
    best[: before + 1] = entry[::-1]
    size = np.zeros((before + n + 1, blocks), np.int16)
    start = np.zeros((before + n + 1, blocks), np.int32)
    start[: before + 1] = np.arange(before, -1, -1)[:, None]
    single, all_ = entry.shape[2] == 1, np.arange(blocks)
    flat = best[:, :, 0]
    for e in range(n):
        at = before + e + 1
        if single:
            options = flat[at - 2 * k + 1 : at - k + 1][::-1] + price[e]
            g = options.argmin(0)
            flat[at] = options[g, all_]
            size[at] = g + k
            start[at] = start[at - k - g, all_]
        else:
            best[at] = (best[at - 2 * k + 1 : at - k + 1][::-1] + price[e][:, :, None]).min(0)
    return best, size, start


def solve(x: np.ndarray, y: np.ndarray, h: np.ndarray, k: int, cost: str) -> list[int]:
    """Ends (1-based ranks) of the groups of a cheapest partition of a whole sequence."""
    before = 2 * k - 2
    entry = np.full((before + 1, 1, 1), np.inf)
    entry[0] = 0.0
    best, size, _ = prefix_costs(prices(x, y, h, k, cost).T[:, :, None], k, entry)
    if not np.isfinite(best[-1, 0, 0]):
        raise InfeasibleAnonymity(f"{len(x)} users cannot form a group of {k}")
    ends, e = [], len(x)
    while e:
        ends.append(e)
        e -= int(size[before + e, 0])
    return ends[::-1]


def partition_users(users: DataFrame, k: int, cost: str = "area", block: int | None = None) -> DataFrame:
    """users with group_id (1-based, in curve order).

    users: user_id, x, y, h, rank (dense, 1-based). Fewer than K users are infeasible; an empty
    input gives an empty result. Group sizes lie in K..2K-1. block: users of a block, and of the
    longest sequence that is not cut, where WHOLE and BLOCK shall not hold.
    """
    if k < 1:
        raise ValueError("K must be at least 1")
    n = users.count()
    users = users.select("user_id", F.col("x").cast("int").alias("x"), F.col("y").cast("int").alias("y"), "h", "rank")
    if not n:
        return users.withColumn("group_id", F.lit(None).cast("bigint"))
    if n < k:
        raise InfeasibleAnonymity(f"{n} users cannot form a group of {k}")
    if n <= max(block or WHOLE, 4 * k):
        ends = users.groupBy(F.lit(0).alias("all")).applyInPandas(_whole(k, cost), "lo bigint, hi bigint, group_id bigint")
    else:
        ends = _blocked(users, n, k, cost, max(block or BLOCK, 4 * k))
    return _label(users, ends)


def _whole(k: int, cost: str):
    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("rank")
        ends = np.array(solve(pdf.x.to_numpy(), pdf.y.to_numpy(), pdf.h.to_numpy(), k, cost))
        return pd.DataFrame({"lo": np.concatenate(([1], ends[:-1] + 1)), "hi": ends, "group_id": np.arange(1, len(ends) + 1)})

    return run


def _label(users: DataFrame, groups: DataFrame) -> DataFrame:
    """Joins users to the rank interval of their group by an equi-join on exploded ranks."""
    ranks = groups.select("group_id", F.explode(F.sequence("lo", "hi")).alias("rank"))
    return users.join(ranks, "rank").select("user_id", "x", "y", "h", "rank", "group_id")


def _side_by_side(pdf: pd.DataFrame, k: int, cost: str, block: int) -> tuple[np.ndarray, np.ndarray, int]:
    """Prices of the blocks of a task, as prefix_costs wants them, their lengths, and the first block's number."""
    pdf = pdf.sort_values("rank")
    own = int(pdf.own.sum())
    flat = prices(pdf.x.to_numpy(), pdf.y.to_numpy(), pdf.h.to_numpy(), k, cost)[:, len(pdf) - own :]
    blocks = -(-own // block)
    price = np.full((k, blocks * block), np.inf)
    price[:, :own] = flat
    lengths = np.minimum(block, own - np.arange(blocks) * block)
    first = (int(pdf["rank"].iloc[len(pdf) - own]) - 1) // block
    return np.ascontiguousarray(price.reshape(k, blocks, block).transpose(2, 0, 1)), lengths, first


def _transfer(k: int, cost: str, block: int):
    width = 2 * k - 1

    def run(pdf: pd.DataFrame) -> pd.DataFrame:
        price, lengths, first = _side_by_side(pdf, k, cost, block)
        entry = np.full((width, len(lengths), width), np.inf)
        entry[np.arange(width), :, np.arange(width)] = 0.0
        best, _, _ = prefix_costs(price, k, entry)
        # Row v: v users uncovered at exit.
        tables = [best[width - 1 + n - np.arange(width), b].ravel().tolist() for b, n in enumerate(lengths.tolist())]
        return pd.DataFrame({"id": first + np.arange(len(lengths)), "value": tables})

    return run


def _replay(k: int, cost: str, block: int):
    width = 2 * k - 1

    def run(key, pdf: pd.DataFrame, states: pd.DataFrame) -> pd.DataFrame:
        price, lengths, first = _side_by_side(pdf, k, cost, block)
        entry = np.array(states.sort_values("id").state.tolist()).T[:, :, None]
        _, size, start = prefix_costs(price, k, entry)
        # For each count uncovered at exit the count uncovered at entry, and the sizes to walk back by.
        maps = [start[width - 1 + n - np.arange(width), b].astype(float).tolist() for b, n in enumerate(lengths.tolist())]
        sizes = [size[width - 1 :, b].astype("<i2").tobytes() for b in range(len(lengths))]
        return pd.DataFrame({"block": first + np.arange(len(lengths)), "value": maps, "sizes": sizes})

    return run


def _walk(n: int, block: int):
    def run(batches):
        for pdf in batches:
            ends = []
            for b, sizes, state in zip(pdf.block, pdf.sizes, pdf.state, strict=True):
                size, first, own = np.frombuffer(sizes, "<i2"), b * block, []
                e = min(block, n - first) - int(state[0])
                while e > 0:
                    own.append(first + e)
                    e -= int(size[e])
                ends.append(own)
            yield pd.DataFrame({"ends": ends})

    return run


def _states(rows: DataFrame, count: int, start: list[float], step: Callable, compose: Callable) -> DataFrame:
    """id, state: what stands before each of `count` rows (id, value) if step is applied to one after the other.

    Up to FAN rows this is done by the driver; more are first composed by FAN in tasks.
    """
    if count <= FAN:
        values = {r.id: r.value for r in rows.collect()}
        out, state = [], np.array(start)
        for i in range(count):
            out.append((i, [float(x) for x in state]))
            state = step(state, np.array(values[i]))
        return rows.sparkSession.createDataFrame(out, "id long, state array<double>")

    def composed(key, pdf: pd.DataFrame) -> pd.DataFrame:
        values = [np.array(v) for v in pdf.sort_values("id").value]
        one = values[0]
        for v in values[1:]:
            one = compose(one, v)
        return pd.DataFrame({"id": [key[0]], "value": [one.tolist()]})

    def spread(key, pdf: pd.DataFrame, above: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values("id")
        out, state = [], np.array(above.state.iloc[0])
        for v in pdf.value:
            out.append(state.tolist())
            state = step(state, np.array(v))
        return pd.DataFrame({"id": pdf.id.to_numpy(), "state": out})

    fan = FAN
    parents = rows.withColumn("up", F.floor(F.col("id") / fan))
    up = staged(parents.groupBy("up").applyInPandas(composed, "id long, value array<double>"), "composed")
    top = _states(up, -(-count // fan), start, step, compose).withColumnRenamed("id", "up")
    return parents.groupBy("up").cogroup(top.groupBy("up")).applyInPandas(spread, "id long, state array<double>")


def _blocked(users: DataFrame, n: int, k: int, cost: str, block: int) -> DataFrame:
    width = 2 * k - 1
    blocks, task = -(-n // block), block * BUNDLE
    own = users.select("rank", "x", "y", "h", F.floor((F.col("rank") - 1) / task).alias("task"), F.lit(True).alias("own"))
    # The users before a task's first block that its groups may reach.
    halo = own.filter((F.col("task") < (n - 1) // task) & ((F.col("rank") - 1) % task >= task - (width - 1))).withColumns({"task": F.col("task") + 1, "own": F.lit(False)})
    parts = own.union(halo)
    square = lambda t: t.reshape(width, width)
    tables = staged(parts.groupBy("task").applyInPandas(_transfer(k, cost, block), "id long, value array<double>"), "transfer")
    start = [0.0] + [np.inf] * (width - 1)
    entries = _states(
        tables, blocks, start,
        lambda e, t: (square(t) + e[None, :]).min(1),
        lambda a, b: (square(b)[:, :, None] + square(a)[None, :, :]).min(1).ravel(),
    ).withColumn("task", F.floor(F.col("id") / BUNDLE))
    replayed = staged(parts.groupBy("task").cogroup(entries.groupBy("task")).applyInPandas(_replay(k, cost, block), "block long, value array<double>, sizes binary"), "replay")
    # From the last block back: no user is uncovered at the end, and a block's entry is the exit of the one before.
    back = replayed.select((F.lit(blocks - 1) - F.col("block")).alias("id"), "value")
    exits = _states(back, blocks, [0.0], lambda v, m: m[v.astype(int)], lambda a, b: b[a.astype(int)])
    walked = replayed.join(exits.select((F.lit(blocks - 1) - F.col("id")).alias("block"), "state"), "block").select("block", "sizes", "state").mapInPandas(_walk(n, block), "ends array<long>")
    numbered = with_rank(walked.select(F.explode("ends").alias("hi")), ["hi"]).withColumnRenamed("rank", "group_id")
    before = numbered.select((F.col("group_id") + 1).alias("group_id"), F.col("hi").alias("prev"))
    return numbered.join(before, "group_id", "left").select((F.coalesce("prev", F.lit(0)) + 1).alias("lo"), "hi", "group_id")


def partition_column(df: DataFrame, column: str, id_col: str, k: int) -> DataFrame:
    """The partition on a relational 1-D attribute: id, value, group_id, and the range that replaces the value."""
    spread = df.select(F.col(id_col).cast("bigint").alias("user_id"), F.col(column).cast("bigint").alias("h"))
    ranked = with_rank(spread, ["h", "user_id"])
    groups = partition_users(ranked.select("user_id", F.lit(0).alias("x"), F.lit(0).alias("y"), "h", "rank"), k, "extent")
    ranges = groups.groupBy("group_id").agg(F.min("h").alias("lo_value"), F.max("h").alias("hi_value"))
    return groups.join(ranges, "group_id").select(F.col("user_id").alias("id"), F.col("h").alias("value"), "group_id", "lo_value", "hi_value")
