"""Space-filling curves as Column expressions, driven by tables built from the curves' rules."""

from __future__ import annotations

from functools import cache

from pyspark.sql import Column
from pyspark.sql import functions as F

ORDER = 16
CHUNK = 4


def hilbert_point(x: int, y: int, order: int = ORDER) -> int:
    """Curve value of one lattice point, level by level from the top bit."""
    h = 0
    for level in reversed(range(order)):
        bx, by, low = x >> level & 1, y >> level & 1, (1 << level) - 1
        h = h << 2 | (3 * bx ^ by)
        x, y = x & low, y & low
        if not by:
            x, y = (low - y, low - x) if bx else (y, x)
    return h


@cache
def _forward() -> tuple[int, ...]:
    """Entry at state * 256 + x * 16 + y: eight curve bits, then the next state.

    A state is whether the remaining coordinates are complemented (bit 1) and swapped (bit 0).
    """
    out = []
    for state in range(4):
        for x in range(1 << CHUNK):
            for y in range(1 << CHUNK):
                flip, swap, digits = state >> 1, state & 1, 0
                for level in reversed(range(CHUNK)):
                    bx, by = x >> level & 1 ^ flip, y >> level & 1 ^ flip
                    if swap:
                        bx, by = by, bx
                    digits = digits << 2 | (3 * bx ^ by)
                    if not by:
                        flip, swap = flip ^ bx, swap ^ 1
                out.append(digits | (flip << 1 | swap) << 8)
    return tuple(out)


@cache
def _backward() -> tuple[int, ...]:
    """Entry at state * 256 + eight curve bits: x, y, then the next state."""
    out = [0] * 1024
    for at, entry in enumerate(_forward()):
        state, xy = at >> 8, at & 255
        out[state << 8 | entry & 255] = xy | entry >> 8 << 8
    return tuple(out)


def _table(entries: tuple[int, ...]) -> Column:
    return F.expr(f"array({', '.join(map(str, entries))})")


def _chunks(order: int) -> tuple[int, int]:
    """Number of chunks, and the start state that stands for the padding levels before the first."""
    if not 1 <= order <= 31:
        raise ValueError("order must be in 1..31")
    count = -(-order // CHUNK)
    return count, (count * CHUNK - order) % 2


def hilbert(x: Column, y: Column, order: int = ORDER) -> Column:
    """Curve value (bigint) of lattice points in [0, 2^order); null where a coordinate is null."""
    count, start = _chunks(order)
    table, entry, h = _table(_forward()), None, None
    for c in reversed(range(count)):
        part = lambda v, c=c: F.shiftright(v, CHUNK * c).bitwiseAND(F.lit(15)).cast("int")
        state = F.lit(start) if entry is None else F.shiftright(entry, 8)
        entry = F.get(table, state * 256 + part(x) * 16 + part(y))
        digits = entry.bitwiseAND(F.lit(255)).cast("bigint")
        h = digits if h is None else F.shiftleft(h, 8).bitwiseOR(digits)
    return h


def hilbert_inverse(h: Column, order: int = ORDER) -> tuple[Column, Column]:
    """Lattice coordinates (int) of curve values."""
    count, start = _chunks(order)
    table, entry, x, y = _table(_backward()), None, None, None
    for c in reversed(range(count)):
        state = F.lit(start) if entry is None else F.shiftright(entry, 8)
        entry = F.get(table, state * 256 + F.shiftright(h, 8 * c).bitwiseAND(F.lit(255).cast("bigint")).cast("int"))
        cx, cy = F.shiftright(entry, 4).bitwiseAND(F.lit(15)), entry.bitwiseAND(F.lit(15))
        x = cx if x is None else F.shiftleft(x, CHUNK).bitwiseOR(cx)
        y = cy if y is None else F.shiftleft(y, CHUNK).bitwiseOR(cy)
    return x, y


def morton(x: Column, y: Column, order: int = ORDER) -> Column:
    """Z-order value: the bits of x and y in turn, x first."""

    def spread(v: Column) -> Column:
        v = v.cast("bigint")
        for shift, mask in ((16, 0x0000FFFF0000FFFF), (8, 0x00FF00FF00FF00FF), (4, 0x0F0F0F0F0F0F0F0F), (2, 0x3333333333333333), (1, 0x5555555555555555)):
            v = v.bitwiseOR(F.shiftleft(v, shift)).bitwiseAND(F.lit(mask))
        return v

    if not 1 <= order <= 31:
        raise ValueError("order must be in 1..31")
    return F.shiftleft(spread(x), 1).bitwiseOR(spread(y))


def ranges_for_box(x0: int, y0: int, x1: int, y1: int, order: int = ORDER, most: int = 64) -> list[tuple[int, int]]:
    """Curve ranges that cover a box, at most `most` of them: predicates that prune sorted files."""
    found: list[tuple[int, int]] = []
    todo = [(0, 0, order)]
    while todo:
        a, b, level = todo.pop()
        size = 1 << level
        if a > x1 or b > y1 or a + size <= x0 or b + size <= y0:
            continue
        if level == 0 or x0 <= a and y0 <= b and a + size - 1 <= x1 and b + size - 1 <= y1 or len(todo) + len(found) >= 4 * most:
            low = hilbert_point(a, b, order) >> 2 * level << 2 * level
            found.append((low, low + size * size - 1))
            continue
        half = size >> 1
        todo += [(a + i * half, b + j * half, level - 1) for i in (0, 1) for j in (0, 1)]
    merged: list[list[int]] = []
    for low, high in sorted(found):
        if merged and low <= merged[-1][1] + 1:
            merged[-1][1] = max(high, merged[-1][1])
        else:
            merged.append([low, high])
    while len(merged) > most:  # close the smallest gaps
        i = min(range(1, len(merged)), key=lambda k: merged[k][0] - merged[k - 1][1])
        merged[i - 1][1] = merged.pop(i)[1]
    return [(a, b) for a, b in merged]
