"""Regions of interest from pixels: four background subtractors, components, and box consolidation.

A subtractor takes the frames of one video, or of many, in order and marks foreground blocks. A video is one ordered sequence
by nature, so a task has some videos' models, each of the size of one frame, and streams through their frames.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tilelake.operators import gops
from tilelake.sources import scenes
from tilelake.sources.scenes import HIGH, WIDE


def apart(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """|a - b| of bytes."""
    return np.maximum(a, b) - np.minimum(a, b)


class Chance:
    """Seeded numbers of 16 bits for each block and frame."""

    def __init__(self, shape: tuple[int, int]):
        y, x = np.indices(shape)
        h = ((x * 73856093) ^ (y * 19349663)).ravel()
        # What follows is exclusive or, which can be done for blocks and frames apart, and 32 bits of a product.
        self.blocks = ((h ^ (h >> 13)) & 0xFFFFFFFF).astype(np.uint32)

    def __call__(self, frame: int, salt: int, at: np.ndarray | slice = slice(None)) -> np.ndarray:
        h = (frame * 83492791) ^ (salt * 2654435761)
        return (((self.blocks[at] ^ np.uint32((h ^ (h >> 13)) & 0xFFFFFFFF)) * np.uint32(1274126177)) >> 8) & 0xFFFF


class Subtractor:
    """What is kept of a video stands in its row of each table."""

    #: Videos in the tables, and blocks of a picture.
    videos, shape = 0, None

    def foreground(self, luma: np.ndarray, frame: int, at: np.ndarray | None = None) -> np.ndarray:
        """Marks of one video's picture; or of pictures (first axis) of the videos that stand in rows `at`, which are counted on from 0."""
        if at is None:
            return self.foreground(luma[None], frame, np.zeros(1, np.int64))[0]
        if self.shape is None:
            self.shape = luma.shape[1:]
            self.chance = Chance(self.shape)
        flat = luma.astype(np.uint8, copy=False).reshape(len(luma), -1)
        new = at >= self.videos
        if new.any():
            self.videos = int(at.max()) + 1
            self.begin(flat[new], at[new])
        return self.marks(flat, frame, at).reshape(luma.shape)

    def table(self, name: str, rows: np.ndarray, at: np.ndarray) -> None:
        """Put first rows into a table, which grows by doubling."""
        old = self.__dict__.get(name)
        if old is None or len(old) < self.videos:
            more = np.zeros((max(self.videos, 0 if old is None else 2 * len(old)), *rows.shape[1:]), rows.dtype)
            if old is not None:
                more[: len(old)] = old
            self.__dict__[name] = old = more
        old[at] = rows


class FrameDifference(Subtractor):
    def __init__(self, tau: int = 15):
        self.tau = tau

    def begin(self, luma, at):
        self.table("last", luma, at)

    def marks(self, luma, frame, at):
        out = apart(luma, self.last[at]) > self.tau
        self.last[at] = luma
        return out


class TwoPoint(Subtractor):
    """Two background values per block; foreground is far from both. A long foreground becomes background."""

    def __init__(self, tau: int = 15, adopt: int = 60):
        self.tau, self.adopt = tau, adopt

    def begin(self, luma, at):
        self.table("pair", np.stack([luma, luma], 1), at)
        self.table("run", np.zeros(luma.shape, np.min_scalar_type(self.adopt + 1)), at)

    def marks(self, luma, frame, at):
        pair = self.pair[at]
        far = apart(pair, luma[:, None])
        out = far.min(axis=1) > self.tau
        run = np.minimum(self.run[at], self.adopt)
        run += 1
        run *= out
        self.run[at] = run
        some = np.flatnonzero(self.chance(frame, 1) % 16 == 0)
        v, k = np.nonzero(~out[:, some])
        changed = [(v, some[k], 0)]
        if run.max(initial=0) >= self.adopt:
            changed.append((*np.nonzero(run >= self.adopt), 1))
        for v, block, other in changed:
            second = far[v, 0, block] > far[v, 1, block]
            self.pair[at[v], second ^ other, block] = luma[v, block]
        return out


class Mixture(Subtractor):
    """A mixture of `modes` Gaussians per block with learning rate `rate`.

    Most blocks are within the heaviest of their modes, and then no other mode is asked or moved. So each block's heaviest mode is kept
    apart, is tried first and learns at all blocks at once; all modes are gone through only where it is missed.
    """

    def __init__(self, modes: int = 3, rate: float = 0.01, sigmas: float = 2.5, share: float = 0.7):
        self.modes, self.rate, self.sigmas, self.share = modes, rate, sigmas, share

    def begin(self, luma, at):
        x = luma.astype(float)
        modes = np.zeros((len(x), self.modes, x.shape[1]))
        self.table("mean", modes + x[:, None], at)
        self.table("var", modes + 36.0, at)
        modes[:, 0] = 1.0
        self.table("weight", modes, at)
        self.table("is_top", modes, at)
        # Of each block the place of its heaviest mode, as a number and as ones, its mean and its variance.
        self.table("top", np.zeros(luma.shape, np.min_scalar_type(self.modes)), at)
        self.table("top_mean", x, at)
        self.table("top_var", np.full(x.shape, 36.0), at)

    def marks(self, luma, frame, at):
        rows, n = at.tolist(), luma.shape[1]
        delta, step, reach, change = np.empty(luma.shape), np.empty(n), np.empty(n), np.empty((self.modes, n))
        missed = np.empty(luma.shape, bool)
        for r, y, d, m in zip(rows, luma, delta, missed, strict=True):
            d[:] = y
            d -= self.top_mean[r]
            np.sqrt(self.top_var[r], out=reach)
            reach *= self.sigmas
            np.abs(d, out=step)
            np.greater(step, reach, out=m)
        missed |= self.share <= 0
        v, block = np.divmod(np.flatnonzero(missed), n)
        row, place = at[v], np.arange(len(v))
        # Of what is missed as it is now, since the next steps are for what is not.
        mean, var, weight = (t.reshape(len(t), -1)[row, block + n * np.arange(self.modes)[:, None]] for t in (self.mean, self.var, self.weight))
        top = self.top[row, block]
        mean[top, place], var[top, place] = self.top_mean[row, block], self.top_var[row, block]
        for r, d in zip(rows, delta, strict=True):
            # The steps of `learned` in the same order, so that the last bits are the same.
            own, w = self.top_var[r], self.weight[r]
            np.multiply(d, self.rate, out=step)
            self.top_mean[r] += step
            np.multiply(d, d, out=step)
            step -= own
            step *= self.rate
            own += step
            np.maximum(own, 4.0, out=own)
            np.subtract(self.is_top[r], w, out=change)
            change *= self.rate
            w += change
            w /= total(w)
        if len(row):
            marked, mean, var, weight = self.learned(luma[v, block].astype(float), mean, var, weight)
            missed[v, block] = marked
            now = weight.argmax(axis=0)
            for t, x in ((self.mean, mean), (self.var, var), (self.weight, weight)):
                t.reshape(len(t), -1)[row, block + n * np.arange(self.modes)[:, None]] = x
            moved = np.flatnonzero(now != top)
            self.is_top[row[moved], top[moved], block[moved]] = 0.0
            self.is_top[row[moved], now[moved], block[moved]] = 1.0
            self.top[row, block], self.top_mean[row, block], self.top_var[row, block] = now, mean[now, place], var[now, place]
        return missed

    def learned(self, x, mean, var, weight):
        """Marks of some blocks, and their modes (first axis) after they have seen x."""
        number = np.arange(self.modes)[:, None]
        hit = np.abs(x - mean) <= self.sigmas * np.sqrt(var)
        best = np.where(hit, weight, -1).argmax(axis=0)
        matched = np.take_along_axis(hit, best[None], 0)[0]
        own = (number == best) & matched
        # What weighs more than the best one, in falling order.
        order = np.argsort(-weight, axis=0, kind="stable")
        sums = np.cumsum(np.take_along_axis(weight, order, 0), axis=0)
        before = np.zeros(sums.shape)
        before[1:] = sums[:-1]
        background = np.zeros(hit.shape, bool)
        np.put_along_axis(background, order, before < self.share, 0)
        out = ~(own & background).any(axis=0)
        weight = weight + self.rate * (own - weight)
        delta = x - mean
        mean = mean + own * self.rate * delta
        var = np.maximum(4.0, var + own * self.rate * (delta**2 - var))
        lightest = (number == weight.argmin(axis=0)) & ~matched
        mean, var = np.where(lightest, x, mean), np.where(lightest, 36.0, var)
        weight = np.where(lightest, 0.05, weight)
        return out, mean, var, weight / total(weight)


def total(weight: np.ndarray) -> np.ndarray:
    """Sums over modes, one after the other."""
    out = weight[0].copy()
    for w in weight[1:]:
        out += w
    return out


class SampleBased(Subtractor):
    """Stored samples per block; background has enough samples close by. Samples refresh at random in time and space."""

    def __init__(self, samples: int = 20, radius: int = 20, least: int = 2, every: int = 16):
        self.count, self.radius, self.least, self.every = samples, radius, least, every

    def begin(self, luma, at):
        high, wide = self.shape
        padded = np.pad(luma.reshape(-1, high, wide), ((0, 0), (1, 1), (1, 1)), mode="edge")
        y, x = (c.ravel() for c in np.indices(self.shape))
        self.table("samples", np.stack([padded[:, y + self.chance(s, 2) % 3, x + self.chance(s, 3) % 3] for s in range(self.count)], 1), at)

    def marks(self, luma, frame, at):
        wide = self.shape[1]
        low = np.clip(luma.astype(np.int16) - self.radius, 0, 255).astype(np.uint8)
        span = np.clip(luma.astype(np.int16) + self.radius, 0, 255).astype(np.uint8) - low
        close, near = np.empty(luma.shape, np.min_scalar_type(self.count)), np.empty(self.samples.shape[1:], np.uint8)
        for r, lo, most, n in zip(at.tolist(), low, span, close, strict=True):
            # What is below the lowest turns over to more than the span.
            np.subtract(self.samples[r], lo, out=near)
            np.add.reduce((near <= most).view(np.uint8), axis=0, dtype=close.dtype, out=n)
        out = close < self.least
        own = np.flatnonzero(self.chance(frame, 5) % self.every == 0)
        self.put(luma, at, out, own, own, frame)
        some = np.flatnonzero(self.chance(frame, 6) % self.every == 0)
        step = self.chance(frame, 7, some).astype(np.int64) % 9
        y, x = np.clip(some // wide + step // 3 - 1, 0, self.shape[0] - 1), np.clip(some % wide + step % 3 - 1, 0, wide - 1)
        self.put(luma, at, out, some, y * wide + x, frame)
        return out

    def put(self, luma, at, out, some, to, frame):
        """Where some blocks are background, their values are samples of the blocks `to` from now on."""
        slot = self.chance(frame, 4, some) % self.count
        v, k = np.nonzero(~out[:, some])
        self.samples[at[v], slot[k], to[k]] = luma[v, some[k]]


METHODS = {"frame_difference": FrameDifference, "two_point": TwoPoint, "mixture": Mixture, "sample": SampleBased}


def mask_to_boxes(mask: np.ndarray, least: int = 2) -> list[tuple[int, int, int, int]]:
    """Bounding boxes x, y, w, h of the 8-connected components of at least `least` blocks, in order of their first."""
    return list(zip(*(c.tolist() for c in boxes_of(mask[None], None, least)[1:]), strict=True))


def merge_boxes(boxes: list[tuple[int, int, int, int]], theta: float = 2.0, transitive: bool = True):
    """Merge boxes whose centres are at most theta times the smaller diagonal apart: to a fixpoint of the closure, or one pass."""
    def close(a, b):
        dx, dy = (a[0] + a[2] / 2) - (b[0] + b[2] / 2), (a[1] + a[3] / 2) - (b[1] + b[3] / 2)
        return np.hypot(dx, dy) <= theta * min(np.hypot(a[2], a[3]), np.hypot(b[2], b[3])) + 1e-9

    root = list(range(len(boxes)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(boxes)):
        for j in range(i + 1, len(boxes)):
            if close(boxes[i], boxes[j]):
                if transitive:
                    a, b = find(i), find(j)
                    root[max(a, b)] = min(a, b)
                elif root[i] == i and root[j] == j and i not in root[i + 1 :]:
                    root[j] = i
    groups: dict[int, list] = {}
    for i, b in enumerate(boxes):
        groups.setdefault(find(i), []).append(b)
    out = []
    for own in groups.values():
        x, y = min(b[0] for b in own), min(b[1] for b in own)
        out.append((x, y, max(b[0] + b[2] for b in own) - x, max(b[1] + b[3] for b in own) - y))
    return out


#: Pictures whose marks are searched for components at once.
PICTURES = 512
ROIS = "video long, frame long, x int, y int, w int, h int"


def around(group: np.ndarray, x, y, to_x, to_y):
    """Bounds of the boxes of each group, in order of the groups' numbers, and each box's place among the groups."""
    order = np.argsort(group, kind="stable")
    start = gops.runs(group[order])
    low, high = ([f.reduceat(c[order], start) for c in own] for f, own in ((np.minimum, (x, y)), (np.maximum, (to_x, to_y))))
    return *low, *high, order, start


def boxes_of(marks: np.ndarray, theta: float | None, least: int = 2):
    """Of many pictures' marks: picture, x, y, w, h of what mask_to_boxes and merge_boxes (to a fixpoint) find in each."""
    n, high, wide = marks.shape
    at = np.flatnonzero(marks)
    if not len(at):
        return [at] * 5
    # Runs of blocks in a line, linked with those that they touch in the line below.
    line, x = at // wide, at % wide
    first = np.concatenate(([True], (at[1:] != at[:-1] + 1) | (line[1:] != line[:-1])))
    last = np.append(first[1:], True)
    of, y = line[first] // high, line[first] % high
    lo, hi = x[first], x[last]
    place = (of * (high + 1) + y) * (wide + 2)
    a = np.searchsorted(place + hi, place + wide + 2 + lo - 1, "left")
    links = np.maximum(0, np.searchsorted(place + lo, place + wide + 2 + hi + 1, "right") - a)
    above = np.repeat(np.arange(len(lo)), links)
    below = a[above] + np.arange(len(above)) - np.repeat(np.cumsum(links) - links, links)
    x, y, to_x, to_y, order, start = around(gops.components(len(lo), above, below), lo, y, hi + 1, y + 1)
    large = np.add.reduceat((hi - lo + 1)[order], start) >= least
    of, x, y, to_x, to_y = (c[large] for c in (of[order][start], x, y, to_x, to_y))
    if theta is not None and len(of):
        mid, long = ((x + (to_x - x) / 2), (y + (to_y - y) / 2)), np.hypot(to_x - x, to_y - y)
        ends = [[np.empty(0, np.int64)], [np.empty(0, np.int64)]]
        for d in range(1, int(np.bincount(of).max())):
            i = np.flatnonzero(of[d:] == of[:-d])
            j = i + d
            i = i[close := np.hypot(*(c[i] - c[j] for c in mid)) <= theta * np.minimum(long[i], long[j]) + 1e-9]
            ends[0].append(i)
            ends[1].append(j[close])
        *box, order, start = around(gops.components(len(of), *map(np.concatenate, ends)), x, y, to_x, to_y)
        of, (x, y, to_x, to_y) = of[order][start], box
    return of, x, y, to_x - x, to_y - y


def regions(pictures, make, theta: float | None):
    """Batches of ROIS in pictures (see scenes.Pictures)."""
    group, model, held, n = None, None, [], 0

    def found():
        frame, video, marks = (np.concatenate(x) for x in zip(*held, strict=True))
        of, *box = boxes_of(marks, theta)
        columns = [pa.array(x[of], pa.int64()) for x in (video, frame)] + [pa.array(x, pa.int32()) for x in box]
        return pa.RecordBatch.from_arrays(columns, ["video", "frame", *"xywh"])

    for own, frame, video, luma in pictures:
        if model is None or own != group:
            group, model, rows = own, make(), {}
        at = np.array([rows.setdefault(v, len(rows)) for v in video.tolist()])
        held.append((np.full(len(video), frame), video, model.foreground(luma, frame, at)))
        n += len(video)
        if n >= PICTURES:
            yield found()
            held, n = [], 0
    if held:
        yield found()


def extract_rois(frames: DataFrame | scenes.Pictures, method: str = "sample", theta: float | None = 2.0, in_order: bool = False, **options) -> DataFrame:
    """(video, frame, luma) -> video, frame, x, y, w, h of the regions that differ from the background.

    in_order: each video's frames are in one partition and in order already, so pictures are not moved.
    """
    make = METHODS[method]

    def look(pictures):
        return regions(pictures, lambda: make(**options), theta)

    if isinstance(frames, scenes.Pictures):
        return frames.looked(look, ROIS)

    def run(batches):
        def one_by_one():
            for batch in batches:
                for v, f, luma in zip(*(batch.column(c).to_pylist() for c in ("video", "frame", "luma")), strict=True):
                    yield v, f, np.array([v]), np.frombuffer(luma, np.uint8).reshape(1, HIGH, WIDE)

        return look(one_by_one())

    ordered = frames.select("video", "frame", "luma")
    if not in_order:
        ordered = ordered.repartition("video").sortWithinPartitions("video", "frame")
    return ordered.mapInArrow(run, ROIS)


def frame_difference_cells(cells: DataFrame, tau: int = 15) -> DataFrame:
    """The difference subtractor in SQL over (video, frame, cx, cy, luma): the rows that are foreground."""
    w = Window.partitionBy("video", "cx", "cy").orderBy("frame")
    return cells.withColumn("last", F.lag("luma").over(w)).where(F.abs(F.col("luma") - F.col("last")) > tau).drop("last")


def fidelity(rois: DataFrame, truth: DataFrame) -> DataFrame:
    """objects, held (objects within one region of their frame), object_area, roi_area."""
    r = rois.select("video", "frame", *[F.col(c).alias(f"r{c}") for c in "xywh"])
    inside = F.expr("rx <= x and ry <= y and x + w <= rx + rw and y + h <= ry + rh")
    held = truth.join(r, ["video", "frame"]).where(inside).select("video", "frame", "object_id").distinct()
    parts = [
        truth.agg(F.count(F.lit(1)).alias("v")).select(F.lit("objects").alias("measure"), "v"),
        held.agg(F.count(F.lit(1)).alias("v")).select(F.lit("held"), "v"),
        truth.agg(F.sum(F.expr("cast(w * h as long)")).alias("v")).select(F.lit("object_area"), "v"),
        rois.agg(F.coalesce(F.sum(F.expr("cast(w * h as long)")), F.lit(0)).alias("v")).select(F.lit("roi_area"), "v"),
    ]
    out = parts[0]
    for p in parts[1:]:
        out = out.union(p)
    return out
