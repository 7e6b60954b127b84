"""Closed rectangles of a weighted Boolean matrix: rows against column groups that share a row mask.

Every miner takes (masks, weights, n, min rows, min columns) and yields (row mask, columns): all row sets that are exactly the common
rows of the columns holding them, with enough rows and columns.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np

from boxmine.functions.bits import members


def rect_split(masks: list[int], weights: list[int], n: int, min_r: int, min_c: int) -> Iterator[tuple[int, int]]:
    """Splits on zeros: the first row that some column lacks is dropped, or else those columns are; settled rows stay."""
    every = (1 << n) - 1
    m, w = np.asarray(masks, np.int64), np.asarray(weights, np.int64)
    if n < min_r or not len(m) or w.sum() < min_c:
        return
    # a node: rows, its column groups' masks and weights, the rows that all of them have, settled rows
    stack = [(every, m, w, int(np.bitwise_and.reduce(m)), 0)]
    while stack:
        rows, m, w, both, track = stack.pop()
        zero = rows & ~both
        if not zero:
            yield rows, int(w.sum())
            continue
        low = zero & -zero
        if not track & low and (rows ^ low).bit_count() >= min_r:
            stack.append((rows ^ low, m, w, both, track))
        keep = (m & low) != 0
        if (kept := w[keep]).sum() >= min_c:
            left = m[keep]
            shared = int(np.bitwise_and.reduce(left))
            # a dropped row that all remaining columns have would extend whatever comes of this
            if not shared & ~rows & every:
                stack.append((rows, left, kept, shared, track | low))


def rect_intersect(masks: list[int], weights: list[int], n: int, min_r: int, min_c: int) -> Iterator[tuple[int, int]]:
    """Closed row sets are the intersections of column masks; those too small have no larger ones below them."""
    m, w = np.asarray(masks, np.int64), np.asarray(weights, np.int64)
    closed = np.zeros(0, np.int64)
    for mask in np.unique(m[np.bitwise_count(m) >= max(1, min_r)]):
        met = np.append(closed & mask, mask)
        closed = np.union1d(closed, met[np.bitwise_count(met) >= max(1, min_r)])
    for rows in closed.tolist():
        size = int(w[(m & rows) == rows].sum())
        if size >= min_c:
            yield rows, size


def rect_column_growth(masks: list[int], weights: list[int], n: int, min_r: int, min_c: int) -> Iterator[tuple[int, int]]:
    """Grows sets of columns, each closed at once; a set that closes over an earlier column has been met already."""
    masks, weights = [int(x) for x in masks], [int(x) for x in weights]
    every = (1 << n) - 1
    full = sum(w for m, w in zip(masks, weights, strict=True) if m == every)
    if full >= min_c and full and n >= min_r:
        yield every, full
    stack = [(-1, every)]
    while stack:
        last, rows = stack.pop()
        for i in range(last + 1, len(masks)):
            new = rows & masks[i]
            if new.bit_count() < max(1, min_r) or new == rows:
                continue
            if any(masks[j] & new == new and masks[j] & rows != rows for j in range(i)):
                continue
            size = sum(w for m, w in zip(masks, weights, strict=True) if m & new == new)
            if size >= min_c:
                yield new, size
            stack.append((i, new))


RECT_MINERS = {"split": rect_split, "intersect": rect_intersect, "column_growth": rect_column_growth}


def mine_rectangles(masks: list[int], weights: list[int], n: int, min_r: int, min_c: int, rect: str = "split") -> list[tuple[list[int], int]]:
    """(rows, columns) of each closed rectangle."""
    return sorted((members(r), c) for r, c in RECT_MINERS[rect](masks, weights, n, min_r, min_c))
