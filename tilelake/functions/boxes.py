"""Box predicates and measures as Column functions; a box is x, y, w, h columns with a common prefix."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def _box(prefix: str):
    return [F.col(f"{prefix}{c}") for c in "xywh"]


def overlap_area(a: str, b: str) -> Column:
    (ax, ay, aw, ah), (bx, by, bw, bh) = _box(a), _box(b)
    wide = F.least(ax + aw, bx + bw) - F.greatest(ax, bx)
    high = F.least(ay + ah, by + bh) - F.greatest(ay, by)
    return F.greatest(wide, F.lit(0)) * F.greatest(high, F.lit(0))


def intersects(a: str, b: str) -> Column:
    return overlap_area(a, b) > 0


def contains(a: str, b: str) -> Column:
    (ax, ay, aw, ah), (bx, by, bw, bh) = _box(a), _box(b)
    return (ax <= bx) & (ay <= by) & (bx + bw <= ax + aw) & (by + bh <= ay + ah)


def iou(a: str, b: str) -> Column:
    (_, _, aw, ah), (_, _, bw, bh) = _box(a), _box(b)
    common = overlap_area(a, b)
    return common / (aw * ah + bw * bh - common)


def centre_distance2(a: str, b: str) -> Column:
    """Four times the squared distance of the centres, an integer."""
    (ax, ay, aw, ah), (bx, by, bw, bh) = _box(a), _box(b)
    dx, dy = 2 * ax + aw - 2 * bx - bw, 2 * ay + ah - 2 * by - bh
    return dx * dx + dy * dy


def diagonal2(a: str) -> Column:
    _, _, w, h = _box(a)
    return w * w + h * h
