"""Many GOPs at once in numpy: bands, cells, representative tiles, pseudo-labels, cheapest layouts, tiles and what is in them.

A task takes whole GOPs from a stream of boxes that is sorted by GOP, and yields one row a GOP with nested lists, so a scene
is moved once. The steps give what the operators of `layout` and `semantic` give one after the other.
"""

from __future__ import annotations

import re
import time
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilelake.sources.scenes import HIGH, WIDE, G

#: Rows that are worked on at once (more if a GOP has more), and entries of the largest array of the search.
ROWS, ENTRIES = 200_000, 250_000
#: The same of paths, which have about six boxes each.
PATHS = ROWS // 6
STEPS = ("bands", "cells", "plabels", "layouts", "tiles", "seen")
SCHEMA = """video long, gop long, bands array<struct<axis: string, r: int, lo: int, hi: int>>,
cells array<struct<ri: int, rj: int, xlo: int, xhi: int, ylo: int, yhi: int, labels: long>>,
sequences array<struct<frame: long, area: long, object_id: long, plabel: int, label: int>>,
cost long, row_mask long, col_mask long, searcher string, most long,
tiles array<struct<i: int, j: int, x: int, y: int, w: int, h: int, labels: long>>,
seen array<struct<frame: long, i: int, j: int, pixels: int, hits: long, clicks: long, labels: long, object_id: long>>, spent array<double>"""
#: The lists of SCHEMA, with the types of their fields.
FIELDS = {c: [f.split(": ") for f in fields.split(", ")] for c, fields in re.findall(r"(\w+) array<struct<(.+?)>>", SCHEMA)}
#: As records in a binary an axis is a byte, 0 or 1.
AXES = ["x", "y"]
RECORDS = {c: np.dtype([(n, {"string": "i1", "int": "<i4", "long": "<i8"}[t]) for n, t in fields]) for c, fields in FIELDS.items()}
#: What a run sums up of a GOP's frames.
RECORDS["frames"] = np.dtype([(n, "<i8") for n in ("frame", "y", "p", "decode", "detect", "kept")])
#: SCHEMA with each list as a binary, which costs Spark one value a GOP, and beside `spent` the looks of the tiles worked on at once.
RAW = re.sub(r"(\w+) array<struct<.+?>>", r"\1 binary", SCHEMA) + ", met array<struct<labels: long, look: long, id: long>>"


def runs(sorted_keys: np.ndarray) -> np.ndarray:
    """Where each run of equal keys begins."""
    return np.flatnonzero(np.concatenate(([True], sorted_keys[1:] != sorted_keys[:-1]))) if len(sorted_keys) else np.empty(0, np.int64)


def islands(g: np.ndarray, lo: np.ndarray, hi: np.ndarray, n: int):
    """Bands of one axis: their g, lo, hi, number in the GOP; the band of each span; and where each GOP's bands begin."""
    wide = int(hi.max()) + 1
    keys, back = np.unique((g * wide + lo) * wide + hi, return_inverse=True)
    own, ends = keys // wide // wide, keys % wide
    reach = np.maximum.accumulate(own * wide + ends)
    new = np.concatenate(([True], keys[1:] // wide >= reach[:-1]))
    at = np.flatnonzero(new)
    start = np.searchsorted(own[at], np.arange(n + 1))
    of = own[at]
    return of, (keys // wide % wide)[at], np.maximum.reduceat(ends, at), np.arange(len(at)) - start[of], (np.cumsum(new) - 1)[back], start


def components(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The smallest member of each of n points' class under the links a - b."""
    root = np.arange(n)
    while len(a):
        low = np.minimum(root[a], root[b])
        before = root.copy()
        for end in (a, b):
            np.minimum.at(root, root[end], low)
            np.minimum.at(root, end, low)
        root = root[root]
        if (root == before).all():
            break
    return root


def alike(g: np.ndarray, e: np.ndarray, own: np.ndarray, theta: float) -> tuple[np.ndarray, np.ndarray]:
    """Pairs of places of one g (sorted) whose vectors' cosine is over theta; place i has vector e[own[i]]."""
    firsts, seconds = [np.empty(0, np.int64)], [np.empty(0, np.int64)]
    for d in range(1, int(np.bincount(g).max()) if len(g) else 0):
        i = np.flatnonzero(g[d:] == g[:-d])
        i = i[np.einsum("ij,ij->i", e[own[i]], e[own[i + d]]) > theta]
        firsts.append(i)
        seconds.append(i + d)
    return np.concatenate(firsts), np.concatenate(seconds)


def spans(n: int) -> tuple[np.ndarray, np.ndarray]:
    """First and last of each interval of n bands."""
    return np.triu_indices(n)


def merges(n: int, masks: np.ndarray) -> np.ndarray:
    """(masks, intervals) 0/1: the intervals that the dividers of a mask leave."""
    first, last = spans(n)
    bit = lambda k: (masks[:, None] >> np.clip(k, 0, None)[None, :]) & 1
    begins = np.where(first[None, :] == 0, 1, bit(first - 1))
    ends = np.where(last[None, :] == n - 1, 1, bit(last))
    held = np.ones((len(masks), len(first)), bool)
    for k in range(n - 1):
        held &= ~((first <= k) & (k < last))[None, :] | ((masks >> k & 1) == 0)[:, None]
    return (begins.astype(bool) & ends.astype(bool) & held).astype(np.float64)


def tile_costs(rows, cols, table, cost_of, weigh) -> np.ndarray:
    """(GOPs, row intervals, column intervals): the cost of each tile that merging can give, 0 for those without a label."""
    (r1, r2), (c1, c2) = spans(rows.shape[1]), spans(cols.shape[1])
    lines = np.empty((len(table), len(r1), table.shape[2]), table.dtype)
    for k, (a, b) in enumerate(zip(r1.tolist(), r2.tolist(), strict=True)):
        lines[:, k] = table[:, a] if a == b else lines[:, k - 1] | table[:, b]
    labels = np.empty((len(table), len(r1), len(c1)), table.dtype)
    for k, (a, b) in enumerate(zip(c1.tolist(), c2.tolist(), strict=True)):
        labels[:, :, k] = lines[:, :, a] if a == b else labels[:, :, k - 1] | lines[:, :, b]
    high, wide = rows[:, r2, 1] - rows[:, r1, 0], cols[:, c2, 1] - cols[:, c1, 0]
    return np.where(labels != 0, cost_of(weigh(labels), high[:, :, None] * wide[:, None, :]), 0)


def count_labels(labels: np.ndarray) -> np.ndarray:
    return np.bitwise_count(labels).astype(np.int64)


def weighed(weights: np.ndarray):
    """A function of labels (GOPs, ...) to the sums of their weights (GOPs, labels)."""

    def weigh(labels: np.ndarray) -> np.ndarray:
        out = np.zeros(labels.shape, np.int64)
        for k in range(weights.shape[1]):
            out += (labels >> k & 1) * weights[:, k].reshape(-1, *[1] * (labels.ndim - 1))
        return out

    return weigh


def cheapest(rows, cols, table, cost_of, weights=None, most: bool = False):
    """cost, row_mask, col_mask of the cheapest layout of each of many GOPs of one shape, and with most the cost of the dearest.

    rows (GOPs, R, 2), cols (GOPs, C, 2): lo and hi; table (GOPs, R, C): labels as bits. All masks of the shorter axis, a
    programme over intervals on the other; ties as in enumeration. Costs are whole and below 2^53, so sums are exact.
    weights (GOPs, labels): of a GOP's labels, by default 1 each.
    """
    turned = rows.shape[1] > cols.shape[1]
    if turned:
        rows, cols, table = cols, rows, table.transpose(0, 2, 1)
    n_gops, n_rows, n_cols = table.shape
    c1, c2 = spans(n_cols)
    place = {(a, b): k for k, (a, b) in enumerate(zip(c1.tolist(), c2.tolist(), strict=True))}
    n_masks = 1 << (n_rows - 1)
    masks_at_once = max(1, min(n_masks, ENTRIES // max(1, len(c1))))
    gops_at_once = max(1, ENTRIES // (masks_at_once * len(c1)))
    out = [np.full(n_gops, np.iinfo(np.int64).max) for _ in range(3)] + [np.zeros(n_gops, np.int64)]
    for m in range(0, n_masks, masks_at_once):
        masks = np.arange(m, min(n_masks, m + masks_at_once))
        kept = merges(n_rows, masks)
        for s in range(0, n_gops, gops_at_once):
            part = slice(s, s + gops_at_once)
            weigh = count_labels if weights is None else weighed(weights[part])
            costs = tile_costs(rows[part], cols[part], table[part], cost_of, weigh).astype(np.float64)
            costs = np.matmul(kept[None], costs).astype(np.int64)  # (GOPs, masks, column intervals)
            shape = costs.shape[:2]
            plan, own, dear = [np.zeros(shape, np.int64)], [np.zeros(shape, np.int64)], [np.zeros(shape, np.int64)]
            for i in range(1, n_cols + 1):
                best = None
                for j in range(i - 1, -1, -1):
                    tile = costs[:, :, place[j, i - 1]]
                    new, mask = plan[j] + tile, own[j] | (1 << (j - 1) if j else 0)
                    if best is None:
                        best, kept_mask, top = new, mask, dear[j] + tile
                        continue
                    better = (new < best) | (new == best) & (mask < kept_mask)
                    best, kept_mask = np.where(better, new, best), np.where(better, mask, kept_mask)
                    if most:
                        top = np.maximum(top, dear[j] + tile)
                plan.append(best)
                own.append(kept_mask)
                dear.append(top)
            low = plan[-1].min(1)
            tie = np.where(plan[-1] == low[:, None], own[-1] if turned else masks[None], np.iinfo(np.int64).max)
            at = tie.argmin(1)
            mine, other = masks[at], np.take_along_axis(own[-1], at[:, None], 1)[:, 0]
            row, col = (other, mine) if turned else (mine, other)
            old = [x[part] for x in out]
            better = (low < old[0]) | (low == old[0]) & ((row < old[1]) | (row == old[1]) & (col < old[2]))
            for x, new in zip(out, (low, row, col), strict=False):
                x[part] = np.where(better, new, x[part])
            out[3][part] = np.maximum(out[3][part], dear[-1].max(1))
    return out if most else out[:3]


def by_shape(n_rows: np.ndarray, n_cols: np.ndarray):
    """Places of GOPs of each shape."""
    code = n_rows * 100_000 + n_cols
    order = np.argsort(code, kind="stable")
    for part in np.split(order, runs(code[order])[1:]):
        if len(part):
            yield part, int(n_rows[part[0]]), int(n_cols[part[0]])


@dataclass
class Problems:
    """Many GOPs' bands and cells as flat arrays: how many each GOP has, ends of bands by place, and cells by band."""

    n_rows: np.ndarray
    n_cols: np.ndarray
    rows: np.ndarray  # (bands, 2): lo and hi
    cols: np.ndarray
    cell_g: np.ndarray
    ri: np.ndarray
    rj: np.ndarray

    def __post_init__(self):
        self.row_start, self.col_start = (np.concatenate(([0], np.cumsum(n)[:-1])).astype(np.int64) for n in (self.n_rows, self.n_cols))

    def search(self, bits: np.ndarray, cost_of, weights=None, some: np.ndarray | None = None):
        """cost, row_mask, col_mask of the cheapest layout of each GOP (of those in some, a mask), by its cells' bits."""
        n = len(self.n_rows)
        out, of = [np.zeros(n, np.int64) for _ in range(3)], np.arange(n) if some is None else np.flatnonzero(some)
        for at, rows, cols in by_shape(self.n_rows[of], self.n_cols[of]):
            part = of[at]
            slot = np.full(n, -1)
            slot[part] = np.arange(len(part))
            mine = np.flatnonzero(slot[self.cell_g] >= 0)
            table = np.zeros((len(part), rows, cols), np.int64)
            table[slot[self.cell_g[mine]], self.ri[mine], self.rj[mine]] = bits[mine]
            ends = [e[s[part][:, None] + np.arange(c)] for e, s, c in ((self.rows, self.row_start, rows), (self.cols, self.col_start, cols))]
            for x, new in zip(out, cheapest(*ends, table, cost_of, None if weights is None else weights[part]), strict=True):
                x[part] = new
        return out

    def groups(self, row_mask: np.ndarray, col_mask: np.ndarray):
        """Of each cell its tile's row and column in the layouts, counted from 0."""
        below = lambda mask, r: np.bitwise_count(mask[self.cell_g] & ((np.int64(1) << r) - 1)).astype(np.int64)
        return below(row_mask, self.ri), below(col_mask, self.rj)

    def tiles(self, row_mask: np.ndarray, col_mask: np.ndarray, bits: np.ndarray):
        """Area of each tile that holds a cell, and the bits of its cells."""
        gr, gc = self.groups(row_mask, col_mask)
        extents = []
        for ends, n, mask, g in ((self.rows, self.n_rows, row_mask, gr), (self.cols, self.n_cols, col_mask, gc)):
            of = np.repeat(np.arange(len(n)), n)
            r = np.arange(len(of)) - np.repeat(np.cumsum(n) - n, n)
            key = of * 4096 + np.bitwise_count(mask[of] & ((np.int64(1) << r) - 1)).astype(np.int64)
            at = runs(key)
            long = np.maximum.reduceat(ends[:, 1], at) - ends[at, 0]
            extents.append(long[np.searchsorted(key[at], self.cell_g * 4096 + g)])
        keys = (self.cell_g * 4096 + gr) * 4096 + gc
        order = np.argsort(keys, kind="stable")
        at = runs(keys[order])
        return (extents[0] * extents[1])[order][at], np.bitwise_or.reduceat(bits[order], at)

    def within(self, row_mask: np.ndarray, col_mask: np.ndarray):
        """Each tile as a problem of its own (see layout.sub_problems): its GOP, row and column, and the problems."""
        gr, gc = self.groups(row_mask, col_mask)
        keys, sub = np.unique((self.cell_g * 4096 + gr) * 4096 + gc, return_inverse=True)
        sides = []
        for place, ends, start in ((self.ri, self.rows, self.row_start), (self.rj, self.cols, self.col_start)):
            bands, of = np.unique(sub * 4096 + place, return_inverse=True)
            n = np.bincount(bands >> 12, minlength=len(keys))
            at = start[keys[bands >> 12] >> 24] + (bands & 4095)
            sides.append((n, ends[at], of - (np.cumsum(n) - n)[sub]))
        (n_rows, rows, ri), (n_cols, cols, rj) = sides
        return keys >> 24, keys >> 12 & 4095, keys & 4095, Problems(n_rows, n_cols, rows, cols, sub, ri, rj)


def problems(batch: pa.RecordBatch) -> tuple[Problems, dict[str, np.ndarray]]:
    """A batch of layout.packed, or of RAW, and the columns of its cells."""
    flat, counts = {}, {}
    if "bands" in batch.schema.names:
        bands, n = from_records("bands", batch.column("bands"))
        of = np.repeat(np.arange(len(n)), n)
        for k, c in enumerate(("cols", "rows")):
            counts[c] = np.bincount(of[bands["axis"] == k], minlength=len(n))
            flat[c] = {e: bands[e][bands["axis"] == k].astype(np.int64) for e in ("lo", "hi")}
        cells = [from_records(c, batch.column(c)) for c in ("cells", "sequences")]
        counts["cells"] = cells[0][1]
        flat["cells"] = {c: x[c].astype(np.int64) for x, _ in cells for c in x.dtype.names}
    for c in ("rows", "cols", "cells") if not flat else ():
        a = batch.column(c)
        counts[c] = pc.list_value_length(a).to_numpy(zero_copy_only=False).astype(np.int64)
        values = a.flatten()
        flat[c] = {f.name: values.field(f.name).to_numpy(zero_copy_only=False).astype(np.int64) for f in values.type if pa.types.is_integer(f.type)}
    ends = [np.stack((flat[c]["lo"], flat[c]["hi"]), 1) for c in ("rows", "cols")]
    own = np.repeat(np.arange(batch.num_rows), counts["cells"])
    return Problems(counts["rows"], counts["cols"], *ends, own, flat["cells"]["ri"], flat["cells"]["rj"]), flat["cells"]


def weight_table(lists: pa.ListArray, name: str = "weight") -> np.ndarray | None:
    """(GOPs, labels): weights by label, of lists of (label, weight); none where there are more labels than bits."""
    n = pc.list_value_length(lists).to_numpy(zero_copy_only=False).astype(np.int64)
    values = lists.flatten()
    label, weight = (values.field(c).to_numpy(zero_copy_only=False).astype(np.int64) for c in ("label", name))
    if len(label) and (label.max() > 62 or label.min() < 0):
        return None
    out = np.zeros((len(n), int(label.max(initial=0)) + 1), np.int64)
    out[np.repeat(np.arange(len(n)), n), label] = weight
    return out


@dataclass
class Looks:
    """What tiles look like: noise (n, d) by object, prototypes (label, vector)."""

    noise: np.ndarray
    protos: list[tuple[int, np.ndarray]]
    epsilon: float
    #: Vectors that a worker has made are kept, up to so many.
    most: int = 50_000

    def __post_init__(self):
        self.made, self.places = np.empty((0, self.noise.shape[1])), {}

    def __getstate__(self):
        return self.__dict__ | {"made": self.made[:0], "places": {}}

    def of(self, labels: np.ndarray, objects: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Vectors, and which of them each tile has: tiles of one look have one vector, made once."""
        n = len(self.noise)
        if len(self.made) > self.most:
            self.__post_init__()
        known, of = np.unique(labels, return_inverse=True)
        table = np.stack([self.places.setdefault(x, np.full(n, -1, np.int32)) for x in known.tolist()]) if len(known) else np.empty((0, n), np.int32)
        place, looks = table.reshape(-1), of * n + objects % n
        new = np.unique(looks[place[looks] < 0])
        place[new] = len(self.made) + np.arange(len(new))
        self.made = np.concatenate((self.made, self(known[new // n], new % n)))
        self.places |= dict(zip(known.tolist(), table, strict=True))
        own = place[looks]
        return self.made, own

    def __call__(self, labels: np.ndarray, objects: np.ndarray) -> np.ndarray:
        total = self.epsilon * self.noise[objects % len(self.noise)].astype(np.float64)
        for label, proto in self.protos:
            total = total + (labels >> label & 1)[:, None] * proto
        return total / np.sqrt((total * total).sum(1, keepdims=True))


def lists(counts: np.ndarray, columns: dict[str, np.ndarray | pa.Array], kinds: dict[str, pa.DataType]) -> pa.ListArray:
    flat = pa.StructArray.from_arrays([x if isinstance(x, pa.Array) else pa.array(x, kinds[n]) for n, x in columns.items()], list(columns))
    return pa.ListArray.from_arrays(pa.array(np.concatenate(([0], np.cumsum(counts))), pa.int32()), flat)


def as_records(column: str, counts: np.ndarray, columns: dict[str, np.ndarray]) -> pa.Array:
    """A list of SCHEMA as RAW has it: a GOP's records one after the other."""
    kind = RECORDS[column]
    flat = np.empty(int(counts.sum()), kind)
    for n, x in columns.items():
        flat[n] = x
    ends = (np.concatenate(([0], np.cumsum(counts))) * kind.itemsize).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(counts), [None, pa.py_buffer(ends), pa.py_buffer(flat)])


def from_records(column: str, a: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """The records of all GOPs one after the other, and how many each has."""
    kind, a = RECORDS[column], a if a.type == pa.binary() else a.cast(pa.binary())
    _, ends, data = a.buffers()
    ends = np.frombuffer(ends, "<i4")[a.offset : a.offset + len(a) + 1] if len(a) else np.zeros(1, np.int32)
    flat = np.frombuffer(data, np.uint8)[ends[0] : ends[-1]] if data and ends[-1] > ends[0] else np.empty(0, np.uint8)
    return flat.view(kind), np.diff(ends) // kind.itemsize


def listed(raw: DataFrame, *columns: str) -> DataFrame:
    """video, gop and the fields of lists of RAW that have the same number of entries: a row for each entry."""

    def run(batches):
        for batch in batches:
            read = [from_records(c, batch.column(c)) for c in columns]
            counts, keys = read[0][1], [batch.column(c).to_numpy() for c in ("video", "gop")]
            ends = np.cumsum(counts)
            at = 0
            while at < len(counts):
                # GOPs with ROWS entries, or one that has more.
                to = max(at + 1, int(np.searchsorted(ends, (ends[at - 1] if at else 0) + ROWS, "right")))
                part = slice(int(ends[at - 1]) if at else 0, int(ends[to - 1]))
                out = {c: pa.array(np.repeat(x[at:to], counts[at:to])) for c, x in zip(("video", "gop"), keys, strict=True)}
                for c, (flat, _) in zip(columns, read, strict=True):
                    out |= {n: pa.array(np.ascontiguousarray(flat[n][part])) for n in flat.dtype.names}
                if "axis" in out:
                    out["axis"] = pa.DictionaryArray.from_arrays(out["axis"], pa.array(AXES)).cast(pa.string())
                yield pa.RecordBatch.from_arrays(list(out.values()), list(out))
                at = to

    fields = [f"{n} {t}" for c in columns for n, t in FIELDS[c]]
    return raw.select("video", "gop", *columns).mapInArrow(run, ", ".join(["video long", "gop long", *fields]))


def indexed(
    box: dict[str, np.ndarray], looks: Looks | None, theta: float, grid: str, price, most_bits: int, most: bool, greedy, vectors: int | None = None,
) -> pa.RecordBatch:
    """One row a GOP from the boxes of whole GOPs, sorted by video and gop. Without looks, layouts are on true labels.

    vectors: for rows of RAW, how many vectors objects have, or 0 if nobody asks how tiles look.
    """
    clock, spent = [time.perf_counter()], []

    def tick():
        clock.append(time.perf_counter())
        spent.append(clock[-1] - clock[-2])

    video, gop, frame = box["video"], box["gop"], box["frame"]
    at = np.flatnonzero(np.concatenate(([True], (video[1:] != video[:-1]) | (gop[1:] != gop[:-1]))))
    n = len(at)
    g = np.repeat(np.arange(n), np.diff(np.append(at, len(video))))
    x, y, w, h = (box[c].astype(np.int64) for c in "xywh")
    cg, clo, chi, cr, box_col, col_start = islands(g, x, x + w, n)
    rg, rlo, rhi, rr, box_row, row_start = islands(g, y, y + h, n)
    n_cols, n_rows = np.diff(col_start), np.diff(row_start)
    tick()

    # Cells, each with its labels and its representative tile: most area in a frame, then the first frame.
    wide = int(n_cols.max())
    cell_keys, cell = np.unique(box_row * wide + cr[box_col], return_inverse=True)
    cell_row, cell_rj = cell_keys // wide, cell_keys % wide
    cell_g, cell_ri = rg[cell_row], rr[cell_row]
    cell_col = col_start[cell_g] + cell_rj
    n_cells = np.bincount(cell_g, minlength=n)
    off = frame - np.minimum.reduceat(frame, at)[g]
    length = int(off.max()) + 1

    def grouped(key):
        order = np.argsort(key, kind="stable")
        start = runs(key[order])
        return order, start, key[order][start]

    order, start, keys = grouped(cell * length + off)
    area, top = np.add.reduceat((w * h)[order], start), np.maximum.reduceat(box["object_id"][order], start)
    labels = np.bitwise_or.reduceat(box["bit"][order], start)
    of, first = keys // length, runs(keys // length)
    cell_labels = np.bitwise_or.reduceat(labels, first)
    rank = area * length + (length - 1 - keys % length)
    best = np.flatnonzero(rank == np.maximum.reduceat(rank, first)[of])
    cell_frame, cell_area, cell_object = frame[order][start][best], area[best], top[best]
    tick()

    row_mask, col_mask, cost, dearest = (np.zeros(n, np.int64) for _ in range(4))
    searcher, plabel, number = np.full(n, grid, object), np.zeros(len(cell_g), np.int64), np.zeros(len(cell_g), np.int64)
    if grid == "tiles":
        root = components(len(cell_g), *alike(cell_g, *looks.of(cell_labels, cell_object), theta)) if looks else np.arange(len(cell_g))
        plabel = cell_ri[root] * 1000 + cell_rj[root]
        so_far = np.cumsum(root == np.arange(len(root))) - 1
        cell_start = np.concatenate(([0], np.cumsum(n_cells)[:-1]))
        number = so_far[root] - so_far[cell_start][cell_g]
        tick()
        searcher[:] = "dp"
        many = np.maximum.reduceat(number, cell_start) > 62 if looks else np.zeros(n, bool)
        bits = np.where(many[cell_g], 0, 1 << np.minimum(number, 62)) if looks else cell_labels
        for part, rows, cols in by_shape(n_rows, n_cols):
            if min(rows, cols) > most_bits:
                searcher[part] = "greedy"
                continue
            slot = np.full(n, -1)
            slot[part] = np.arange(len(part))
            mine = np.flatnonzero(slot[cell_g] >= 0)
            table = np.zeros((len(part), rows, cols), np.int64)
            table[slot[cell_g[mine]], cell_ri[mine], cell_rj[mine]] = bits[mine]
            ends = [np.stack((lo[s[part][:, None] + np.arange(c)], hi[s[part][:, None] + np.arange(c)]), 2) for lo, hi, s, c in ((rlo, rhi, row_start, rows), (clo, chi, col_start, cols))]
            found = cheapest(*ends, table, price, most=most)
            cost[part], row_mask[part], col_mask[part] = found[:3]
            if most:
                dearest[part] = found[3]
        # What numpy's integers do not hold, and very fine grids, one GOP at a time.
        for p in np.flatnonzero(many | (searcher == "greedy")):
            rows = list(zip(rlo[row_start[p] : row_start[p + 1]].tolist(), rhi[row_start[p] : row_start[p + 1]].tolist(), strict=True))
            cols = list(zip(clo[col_start[p] : col_start[p + 1]].tolist(), chi[col_start[p] : col_start[p + 1]].tolist(), strict=True))
            s = slice(cell_start[p], cell_start[p] + n_cells[p])
            own = [1 << q for q in number[s].tolist()] if looks else cell_labels[s].tolist()
            held = list(zip(cell_ri[s].tolist(), cell_rj[s].tolist(), own, strict=True))
            cost[p], row_mask[p], col_mask[p] = greedy(rows, cols, held, price, searcher[p])
        tick()
    else:
        tick()
        if grid == "fine":
            row_mask, col_mask = (1 << (n_rows - 1)) - 1, (1 << (n_cols - 1)) - 1
        tick()

    # Tiles: groups of rows and columns with a cell, and what is in them frame by frame.
    gr = np.bitwise_count(row_mask[rg] & ((1 << rr) - 1)).astype(np.int64)
    gc = np.bitwise_count(col_mask[cg] & ((1 << cr) - 1)).astype(np.int64)
    row_group, row_at = np.unique(rg * 4096 + gr, return_index=True)
    col_group, col_at = np.unique(cg * 4096 + gc, return_index=True)
    row_low, row_high = rlo[row_at], np.maximum.reduceat(rhi, row_at)
    col_low, col_high = clo[col_at], np.maximum.reduceat(chi, col_at)
    tile_keys, of_cell = np.unique((cell_g * 4096 + gr[cell_row]) * 4096 + gc[cell_col], return_inverse=True)
    tile_g, i, j = tile_keys >> 24, tile_keys >> 12 & 4095, tile_keys & 4095
    in_row, in_col = np.searchsorted(row_group, tile_keys >> 12), np.searchsorted(col_group, tile_g * 4096 + j)
    tx, ty, tw, th = col_low[in_col], row_low[in_row], (col_high - col_low)[in_col], (row_high - row_low)[in_row]
    by_tile = np.argsort(of_cell, kind="stable")
    tile_labels = np.bitwise_or.reduceat(cell_labels[by_tile], runs(of_cell[by_tile]))
    if grid == "untiled":
        tx, ty, tw, th = np.zeros(n, int), np.zeros(n, int), np.full(n, WIDE), np.full(n, HIGH)
    tick()
    order, start, keys = grouped(of_cell[cell] * length + off)
    in_tile = keys // length
    sums = {
        "frame": frame[order][start], "i": i[in_tile], "j": j[in_tile], "pixels": (tw * th)[in_tile], "hits": np.diff(np.append(start, len(order))),
        "clicks": np.add.reduceat(box["asked"][order].astype(np.int64), start), "labels": np.bitwise_or.reduceat(box["bit"][order], start),
        "object_id": np.maximum.reduceat(box["object_id"][order], start),
    }
    tick()

    small = dict.fromkeys(("r", "lo", "hi", "ri", "rj", "xlo", "xhi", "ylo", "yhi", "plabel", "label", "i", "j", *"xywh", "pixels"), pa.int32())
    kinds = dict.fromkeys(("labels", "frame", "area", "object_id", "hits", "clicks"), pa.int64()) | small
    both = np.argsort(np.concatenate((cg, rg)), kind="stable")
    axis = (both >= len(cg)).astype(np.int32)
    if vectors is None:
        nested = lambda column, counts, columns: lists(counts, columns, kinds)
        axis = pa.DictionaryArray.from_arrays(pa.array(axis), pa.array(AXES)).cast(pa.string())
    else:
        nested = as_records
    bands = {"axis": axis} | {c: np.concatenate(v)[both] for c, v in (("r", (cr, rr)), ("lo", (clo, rlo)), ("hi", (chi, rhi)))}
    cells = {"ri": cell_ri, "rj": cell_rj, "xlo": clo[cell_col], "xhi": chi[cell_col], "ylo": rlo[cell_row], "yhi": rhi[cell_row], "labels": cell_labels}
    seqs = {"frame": cell_frame, "area": cell_area, "object_id": cell_object, "plabel": plabel, "label": number}
    times = pa.array([spent] + [None] * (n - 1), pa.list_(pa.float64()))
    columns = {
        "video": pa.array(video[at]), "gop": pa.array(gop[at]), "bands": nested("bands", n_cols + n_rows, bands), "cells": nested("cells", n_cells, cells),
        "sequences": nested("sequences", n_cells, seqs), "cost": pa.array(cost), "row_mask": pa.array(row_mask), "col_mask": pa.array(col_mask), "searcher": pa.array(searcher, pa.string()), "most": pa.array(dearest),
        "tiles": nested("tiles", np.bincount(tile_g, minlength=n), {"i": i, "j": j, "x": tx, "y": ty, "w": tw, "h": th, "labels": tile_labels}),
        "seen": nested("seen", np.bincount(tile_g[in_tile], minlength=n), sums), "spent": times,
    }
    if vectors is not None:
        met = None
        if vectors:
            ids = video[at][tile_g[in_tile]] * 1_000_000_000 + sums["frame"] * 10_000 + sums["i"] * 100 + sums["j"]
            some, of = np.unique(sums["labels"], return_inverse=True)
            key = of * vectors + sums["object_id"] % vectors
            order = np.lexsort((ids, key))
            order = order[runs(key[order])]
            met = [{"labels": a, "look": b, "id": c} for a, b, c in zip(some[key[order] // vectors].tolist(), (key[order] % vectors).tolist(), ids[order].tolist(), strict=True)]
        columns["met"] = pa.array([met] + [None] * (n - 1), pa.list_(pa.struct([("labels", pa.int64()), ("look", pa.int64()), ("id", pa.int64())])))
    return pa.RecordBatch.from_arrays(list(columns.values()), list(columns))


def whole_runs(batches, keys: tuple[str, ...], rows: int = ROWS):
    """Tables of about so many rows that end where the keys (sorted) change."""
    held: list[pa.RecordBatch] = []
    size = 0
    for batch in batches:
        if not batch.num_rows:
            continue
        held.append(batch)
        size += batch.num_rows
        if size < rows:
            continue
        table = pa.Table.from_batches(held)
        change = np.zeros(size - 1, bool)
        for c in keys:
            a = table.column(c).to_numpy()
            change |= a[1:] != a[:-1]
        cut = np.flatnonzero(change)
        if len(cut):
            yield table.slice(0, int(cut[-1]) + 1)
            table = table.slice(int(cut[-1]) + 1)
        held, size = table.combine_chunks().to_batches(), table.num_rows
        rows = max(rows, 2 * size) if not len(cut) else rows
    if held:
        yield pa.Table.from_batches(held)


def unrolled(path: dict[str, np.ndarray], low: np.ndarray, high: np.ndarray) -> dict[str, np.ndarray]:
    """The boxes of paths (see scenes.moved) in those of their frames that lie from low to high."""
    first = path["frame"].astype(np.int64)
    low, high = np.maximum(first, low), np.minimum(first + path["frames"] - 1, high)
    n = np.maximum(0, high - low + 1)
    at = np.repeat(np.arange(len(n)), n)
    box = {c: a[at] for c, a in path.items() if c not in ("frame", "frames", "dx")}
    box["frame"] = low[at] + np.arange(len(at)) - np.repeat(np.cumsum(n) - n, n)
    if "dx" in path:
        box["x"] = np.clip(box["x"] + path["dx"][at] * (box["frame"] - first[at]), 0, WIDE - box["w"].astype(np.int64))
    return box


def index_gops(scene: DataFrame, label: str, looks: Looks | None, theta: float, grid: str, k: int, b: int, most_bits: int = 12, most: bool = False, cost_of=None, vectors: int | None = None) -> DataFrame:
    """scene (boxes, or paths, which are fewer and become boxes where they are worked on) -> SCHEMA, one row a GOP; with most,
    `most` is the cost of the dearest layout. A tile costs cost_of(labels, area), by default labels * (k * area + b). With vectors
    (how many objects have, or 0), rows are those of RAW."""
    from tilelake.operators import layout

    price = cost_of or (lambda weight, area: weight * (k * area + b))
    paths = "frames" in scene.columns
    names = ["video", "gop", "frame", "object_id", "bit", *"xywh", "asked", *(c for c in ("frames", "dx") if paths and c in scene.columns)]
    shared = scene.sparkSession.sparkContext.broadcast(looks)

    def one(rows, cols, held, price, how):
        return (layout.search_greedy if how == "greedy" else layout.search_dp)(rows, cols, held, price)

    def run(batches):
        for table in whole_runs(batches, ("video", "gop"), PATHS if paths else ROWS):
            box = {c: table.column(c).to_numpy() for c in names}
            if paths:
                # Whole numbers are divided towards 0, so GOP 0 has frames on both sides of it.
                gop = box["gop"]
                box = unrolled(box, gop * G - (G - 1) * (gop <= 0), gop * G + (G - 1) * (gop >= 0))
            yield indexed(box, shared.value, theta, grid, price, most_bits, most, one, vectors)

    if paths:
        scene = scene.withColumn("gop", F.explode(F.expr(f"sequence(frame div {G}, (frame + frames - 1) div {G})")))
    boxes = scene.withColumn("asked", (F.col("label") == label).cast("tinyint")).select(names)
    return boxes.repartition("video", "gop").sortWithinPartitions("video", "gop").mapInArrow(run, SCHEMA if vectors is None else RAW)
