"""Tile layouts of a GOP: bands from regions of interest, costs, and the search for the cheapest merged grid.

A layout has row cuts and column cuts. Bands that hold a region (ROI) are islands of its projections; merging happens
between ROI bands only, so a candidate is a pair of bit masks over the gaps between them, where a set bit keeps the
divider. The cost of reading a tile is K * area + B; a layout's cost weighs each tile by the labels in it. With uniform
weights the cost times the number of labels is an integer, which is what all searchers compare.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tilelake.sources.scenes import HIGH, WIDE

K, B = 1, 1000
GOP = ["video", "gop"]


def islands(rois: DataFrame) -> DataFrame:
    """ROI bands by axis: video, gop, axis, r, lo, hi. Touching intervals stay apart, chained overlaps are one."""
    spans = rois.select(
        *GOP,
        F.explode(
            F.array(
                F.struct(F.lit("x").alias("axis"), F.col("x").alias("lo"), (F.col("x") + F.col("w")).alias("hi")),
                F.struct(F.lit("y").alias("axis"), F.col("y").alias("lo"), (F.col("y") + F.col("h")).alias("hi")),
            )
        ).alias("s"),
    ).select(*GOP, "s.*")
    # Partitioned by GOP alone, so that every later step on GOPs keeps the partitioning, and equal spans meet there too.
    spans = spans.repartition(*GOP).distinct()
    w = Window.partitionBy(*GOP, "axis").orderBy("lo", "hi")
    reach = F.max("hi").over(w.rowsBetween(Window.unboundedPreceding, -1))
    starts = spans.withColumn("new", F.when(reach.isNull() | (F.col("lo") >= reach), 1).otherwise(0))
    numbered = starts.withColumn("r", (F.sum("new").over(w.rowsBetween(Window.unboundedPreceding, 0)) - 1).cast("int"))
    return numbered.groupBy(*GOP, "axis", "r").agg(F.min("lo").alias("lo"), F.max("hi").alias("hi"))


def bands(rois: DataFrame) -> DataFrame:
    """All bands of the initial grid, ROI or not: video, gop, axis, k, lo, hi, is_roi; they tile each axis exactly."""
    roi = islands(rois)
    w = Window.partitionBy(*GOP, "axis").orderBy("lo")
    end = F.when(F.col("axis") == "x", WIDE).otherwise(HIGH)
    last = F.lead("lo").over(w).isNull()
    parts = roi.withColumn("before", F.coalesce(F.lag("hi").over(w), F.lit(0))).withColumn("last", last)
    piece = lambda lo, hi, is_roi: F.struct(lo.alias("lo"), hi.alias("hi"), F.lit(is_roi).alias("is_roi"))
    all_ = parts.select(
        *GOP,
        "axis",
        F.explode(
            F.filter(
                F.array(
                    piece(F.col("before"), F.col("lo"), False),
                    piece(F.col("lo"), F.col("hi"), True),
                    piece(F.col("hi"), F.when(F.col("last"), end).otherwise(F.col("hi")), False),
                ),
                lambda p: p["lo"] < p["hi"],
            )
        ).alias("p"),
    ).select(*GOP, "axis", "p.*")
    return all_.select(*GOP, "axis", (F.row_number().over(w) - 1).cast("int").alias("k"), "lo", "hi", "is_roi")


def grid_cells(rois: DataFrame, roi_bands: DataFrame) -> DataFrame:
    """Cells of the ROI grid that hold a region: video, gop, ri, rj, labels (bit set), and the cell's box."""
    rows = roi_bands.where("axis = 'y'").select(*GOP, F.col("r").alias("ri"), F.col("lo").alias("ylo"), F.col("hi").alias("yhi"))
    cols = roi_bands.where("axis = 'x'").select(*GOP, F.col("r").alias("rj"), F.col("lo").alias("xlo"), F.col("hi").alias("xhi"))
    boxes = rois.groupBy(*GOP, "x", "y", "w", "h").agg(F.bit_or("bit").alias("bit"))
    placed = boxes.join(rows, GOP).where("ylo <= y and y + h <= yhi").join(cols, GOP).where("xlo <= x and x + w <= xhi")
    return placed.groupBy(*GOP, "ri", "rj", "xlo", "xhi", "ylo", "yhi").agg(F.bit_or("bit").alias("labels"))


def tiles(all_bands: DataFrame, cells: DataFrame) -> DataFrame:
    """Initial tile table: video, gop, i, j, x, y, w, h, has_roi, labels (0 without a region)."""
    rows = all_bands.where("axis = 'y'").select(*GOP, F.col("k").alias("i"), F.col("lo").alias("y"), (F.col("hi") - F.col("lo")).alias("h"))
    cols = all_bands.where("axis = 'x'").select(*GOP, F.col("k").alias("j"), F.col("lo").alias("x"), (F.col("hi") - F.col("lo")).alias("w"))
    held = cells.select(*GOP, F.col("xlo").alias("x"), F.col("ylo").alias("y"), "labels")
    return (
        rows.join(cols, GOP)
        .join(held, [*GOP, "x", "y"], "left")
        .select(*GOP, "i", "j", "x", "y", "w", "h", F.col("labels").isNotNull().alias("has_roi"), F.coalesce("labels", F.lit(0).cast("long")).alias("labels"))
    )


def tile_cost(area, k=K, b=B):
    return area * k + b


def gop_labels(cells: DataFrame) -> DataFrame:
    """Number of distinct labels n of each GOP; uniform weights are 1 / n."""
    return cells.groupBy(*GOP).agg(F.bit_count(F.bit_or("labels")).cast("long").alias("n"))


def fixed_costs(cells: DataFrame, k: int = K, b: int = B) -> DataFrame:
    """Cost times n of the fine, coarse and untiled layout: video, gop, n, fine, coarse, untiled."""
    count = F.bit_count("labels").cast("long")
    all_ = F.bit_count(F.bit_or("labels")).cast("long")
    box = (F.max("xhi") - F.min("xlo")) * (F.max("yhi") - F.min("ylo"))
    area = (F.col("xhi") - F.col("xlo")) * (F.col("yhi") - F.col("ylo"))
    return cells.groupBy(*GOP).agg(
        all_.alias("n"),
        F.sum(count * tile_cost(area, k, b)).alias("fine"),
        (all_ * tile_cost(box, k, b)).alias("coarse"),
        (all_ * tile_cost(F.lit(WIDE * HIGH), k, b)).alias("untiled"),
    )


def class_cost(cells: DataFrame, k: int = K, b: int = B) -> DataFrame:
    """Cost of each class in the fine layout: K * total area + B * number of its tiles."""
    area = (F.col("xhi") - F.col("xlo")) * (F.col("yhi") - F.col("ylo"))
    bit = F.explode(F.filter(F.sequence(F.lit(0), F.lit(62)), lambda i: F.call_function("getbit", F.col("labels"), i) == 1))
    each = cells.select(*GOP, area.alias("area"), bit.alias("label"))
    return each.groupBy(*GOP, "label").agg(F.count(F.lit(1)).alias("m"), F.sum("area").alias("area"), F.sum(tile_cost(F.col("area"), k, b)).alias("cost"))


def pseudo_cells(cells: DataFrame, plabels: DataFrame) -> DataFrame:
    """cells with pseudo-labels in place of true ones: `label` numbers the GOP's pseudo-labels (video, gop, ri, rj, plabel)
    in order, `labels` is its bit. Bits hold 63 labels; more of them raise an error there, while `search` takes the numbers
    and has no such bound."""
    number = (F.dense_rank().over(Window.partitionBy(*GOP).orderBy("plabel")) - 1).alias("label")
    own = cells.drop("labels").join(plabels, [*GOP, "ri", "rj"]).select(*[c for c in cells.columns if c != "labels"], number)
    bit = F.when(F.col("label") < 63, F.expr("shiftleft(1L, label)")).otherwise(F.raise_error(F.lit("more than 63 labels: use search")).cast("long"))
    return own.withColumn("labels", bit)


def mask_weight(weights: str) -> str:
    """SQL: the sum of an array's entries over the set bits of `labels`."""
    return f"aggregate(sequence(0, size({weights}) - 1), 0L, (s, i) -> s + if(getbit(labels, i) = 1, {weights}[i], 0L))"


def _groups(roi_bands: DataFrame, axis: str, names: tuple[str, str, str, str, str]) -> DataFrame:
    """For each mask over one axis the group and extent of each ROI band."""
    r, mask, group, lo, hi = names
    own = roi_bands.where(F.col("axis") == axis)
    count = own.groupBy(*GOP).agg(F.count(F.lit(1)).alias("c"))
    masked = own.join(count, GOP).select(
        *GOP, "r", "lo", "hi", F.explode(F.expr("sequence(0L, shiftleft(1L, cast(c - 1 as int)) - 1)")).alias(mask)
    )
    masked = masked.withColumn(group, F.expr(f"bit_count({mask} & (shiftleft(1L, r) - 1))"))
    w = Window.partitionBy(*GOP, mask, group)
    return masked.select(*GOP, F.col("r").alias(r), mask, group, F.min("lo").over(w).alias(lo), F.max("hi").over(w).alias(hi))


def candidates(cells: DataFrame, roi_bands: DataFrame, k: int = K, b: int = B, weights: DataFrame | None = None) -> DataFrame:
    """Cost times n of every spanning layout: video, gop, row_mask, col_mask, cost, tiles.

    The layouts of a GOP are 2 to the number of its gaps: this is the baseline of the searchers that follow, for grids of
    a few bands. weights (video, gop, label, weight as an integer) replace the number of labels by their weights' sum.
    """
    rows = _groups(roi_bands, "y", ("ri", "row_mask", "gr", "glo_y", "ghi_y"))
    cols = _groups(roi_bands, "x", ("rj", "col_mask", "gc", "glo_x", "ghi_x"))
    merged = (
        cells.select(*GOP, "ri", "rj", "labels")
        .join(rows, [*GOP, "ri"])
        .join(cols, [*GOP, "rj"])
        .groupBy(*GOP, "row_mask", "col_mask", "gr", "gc")
        .agg(
            F.bit_or("labels").alias("labels"),
            ((F.max("ghi_y") - F.min("glo_y")) * (F.max("ghi_x") - F.min("glo_x"))).alias("area"),
        )
    )
    if weights is None:
        merged = merged.withColumn("count", F.bit_count("labels").cast("long"))
    else:
        listed = F.transform(F.array_sort(F.collect_list(F.struct("label", "weight"))), lambda x: x["weight"].cast("long")).alias("ws")
        merged = merged.join(weights.groupBy(*GOP).agg(listed), GOP).withColumn("count", F.expr(mask_weight("ws")))
    return merged.groupBy(*GOP, "row_mask", "col_mask").agg(
        F.sum(F.col("count") * tile_cost(F.col("area"), k, b)).alias("cost"), F.count(F.lit(1)).alias("tiles")
    )


def best_exhaustive(cells: DataFrame, roi_bands: DataFrame, k: int = K, b: int = B) -> DataFrame:
    """The cheapest spanning layout of each GOP; ties go to the smaller row mask, then column mask."""
    best = F.min(F.struct("cost", "row_mask", "col_mask", "tiles")).alias("b")
    return candidates(cells, roi_bands, k, b).groupBy(*GOP).agg(best).select(*GOP, "b.*")


def packed(cells: DataFrame, roi_bands: DataFrame, weights: DataFrame | None = None) -> DataFrame:
    """One row per GOP with its ROI bands and cells as arrays, for searchers that take one GOP at a time.

    Cells with a column `label` (a number) are searched by it, others by their bits. weights (video, gop, label, weight) come
    along where they are given.
    """
    both = roi_bands.groupBy(*GOP).agg(
        F.array_sort(F.collect_list(F.when(F.col("axis") == "y", F.struct("r", "lo", "hi")))).alias("rows"),
        F.array_sort(F.collect_list(F.when(F.col("axis") == "x", F.struct("r", "lo", "hi")))).alias("cols"),
    )
    own = F.struct("ri", "rj", *[c for c in ("label", "labels") if c in cells.columns])
    out = both.join(cells.groupBy(*GOP).agg(F.array_sort(F.collect_list(own)).alias("cells")), GOP)
    if weights is None:
        return out
    return out.join(weights.groupBy(*GOP).agg(F.collect_list(F.struct("label", "weight")).alias("weights")), GOP)


def _extent(bands_, first, last):
    return bands_[last][1] - bands_[first][0]


def search_dp(rows, cols, cells, cost_of, weigh=int.bit_count):
    """Cheapest (cost, row_mask, col_mask): masks of the shorter axis, interval dynamic programme on the longer.

    cost_of(weight of the labels, area) is the cost of a tile, weigh(labels) by default their number. Ties: the smaller row mask, then the smaller column mask,
    as in enumeration; masks of a prefix are part of what the programme minimises, so no tie is lost.
    """
    turned = len(rows) > len(cols)
    if turned:
        rows, cols, cells = cols, rows, [(c, r, b) for r, c, b in cells]
    table = [[0] * len(cols) for _ in rows]
    for r, c, labels in cells:
        table[r][c] |= labels
    best = None
    for mask in range(1 << (len(rows) - 1)):
        groups, first = [], 0
        for r in range(len(rows)):
            if r == len(rows) - 1 or mask >> r & 1:
                line = [0] * len(cols)
                for q in range(first, r + 1):
                    line = [a | b for a, b in zip(line, table[q], strict=True)]
                groups.append((_extent(rows, first, r), line))
                first = r + 1
        plan: list = [(0, 0)] + [None] * len(cols)  # cost and mask of the first columns
        for i in range(1, len(cols) + 1):
            labels = [0] * len(groups)
            for j in range(i - 1, -1, -1):
                wide, own = _extent(cols, j, i - 1), plan[j][0]
                for g, (high, line) in enumerate(groups):
                    labels[g] |= line[j]
                    if labels[g]:
                        own += cost_of(weigh(labels[g]), high * wide)
                new = (own, plan[j][1] | (1 << (j - 1) if j else 0))
                if plan[i] is None or new < plan[i]:
                    plan[i] = new
        new = (*plan[-1], mask) if turned else (plan[-1][0], mask, plan[-1][1])
        if best is None or new < best:
            best = new
    return best


def layout_cost(rows, cols, cells, row_groups, col_groups, cost_of, weigh=int.bit_count):
    total, union = 0, {}
    row_of = {r: g for g, span in enumerate(row_groups) for r in range(span[0], span[1] + 1)}
    col_of = {c: g for g, span in enumerate(col_groups) for c in range(span[0], span[1] + 1)}
    for r, c, labels in cells:
        union[row_of[r], col_of[c]] = union.get((row_of[r], col_of[c]), 0) | labels
    for (g, q), labels in union.items():
        total += cost_of(weigh(labels), _extent(rows, *row_groups[g]) * _extent(cols, *col_groups[q]))
    return total


def search_greedy(rows, cols, cells, cost_of, weigh=int.bit_count):
    """(cost, row_mask, col_mask): merge the rows and columns that bound the best pair of ROI tiles while it pays."""
    row_groups, col_groups = [(r, r) for r in range(len(rows))], [(c, c) for c in range(len(cols))]

    def absorb(groups, a, b):
        first = min(i for i, g in enumerate(groups) if g[0] <= max(a, 0) <= g[1])
        last = max(i for i, g in enumerate(groups) if g[0] <= b <= g[1])
        return [*groups[:first], (groups[first][0], groups[last][1]), *groups[last + 1 :]]

    now = layout_cost(rows, cols, cells, row_groups, col_groups, cost_of, weigh)
    while True:
        held = sorted({(g[0], q[0]) for r, c, _ in cells for g in row_groups if g[0] <= r <= g[1] for q in col_groups if q[0] <= c <= q[1]})
        best = None
        for i, (r1, c1) in enumerate(held):
            for r2, c2 in held[i + 1 :]:
                new = absorb(row_groups, min(r1, r2), max(r1, r2)), absorb(col_groups, min(c1, c2), max(c1, c2))
                cost = layout_cost(rows, cols, cells, *new, cost_of, weigh)
                if cost < now and (best is None or cost < best[0]):
                    best = (cost, new)
        if best is None:
            masks = [sum(1 << g[1] for g in groups[:-1]) for groups in (row_groups, col_groups)]
            return now, *masks
        now, (row_groups, col_groups) = best


def search(gops: DataFrame, how: str = "auto", k: int = K, b: int = B, most_bits: int = 12, cost_of=None) -> DataFrame:
    """video, gop, cost (times n), row_mask, col_mask, searcher: GOPs of one shape at once, no shuffle.

    how: "dp", "greedy", or "auto": the dynamic programme unless both axes have more than most_bits ROI bands. A tile
    costs cost_of(weight, area), by default weight * (k * area + b), where weight is the sum of its labels' weights, or
    their number if gops have no weights; it is given arrays. Greedy search, labels beyond 62 bits and sums beyond 2^53 go
    GOP by GOP.
    """
    from tilelake.operators.gops import problems

    tile = cost_of or (lambda weight, area: weight * (k * area + b))
    weighted = "weights" in gops.columns

    def run(batches):
        for batch in batches:
            problem, own = problems(batch)
            done = solved(problem, own.get("label"), own.get("labels"), tile, how, most_bits, batch.column("weights") if weighted else None)
            kinds = (pa.int64(), pa.int64(), pa.int64(), pa.string())
            yield pa.RecordBatch.from_arrays(
                [batch.column("video"), batch.column("gop"), *map(pa.array, done, kinds)], ["video", "gop", "cost", "row_mask", "col_mask", "searcher"]
            )

    return gops.mapInArrow(run, "video long, gop long, cost long, row_mask long, col_mask long, searcher string")


def solved(problem, numbers, bits, tile, how: str = "auto", most_bits: int = 12, weights=None, name: str = "weight"):
    """cost, row_mask, col_mask, searcher of the GOPs of a gops.Problems; cells have numbers of labels, or bits.

    weights: a list array of (label, name).
    """
    import numpy as np

    from tilelake.operators.gops import weight_table

    n = len(problem.n_rows)
    dp = np.full(n, how == "dp") if how != "auto" else np.minimum(problem.n_rows, problem.n_cols) <= most_bits
    table = None if weights is None else weight_table(weights, name)
    whole = np.full(n, 64) if table is None else np.abs(table).sum(1)
    fits = dp & (np.bincount(problem.cell_g, minlength=n) * tile(whole.astype(float), float(WIDE * HIGH)) < 2.0**53)
    if weights is not None and table is None:
        fits[:] = False
    if numbers is not None:
        fits[problem.cell_g[numbers > 62]] = False
        bits = np.left_shift(np.int64(1), np.clip(numbers, 0, 62))
    else:
        fits[problem.cell_g[bits < 0]] = False
    done = problem.search(bits, tile, table, fits)
    for p in np.flatnonzero(~fits).tolist():
        rows, cols = (e[s[p] : s[p] + c[p]].tolist() for e, s, c in ((problem.rows, problem.row_start, problem.n_rows), (problem.cols, problem.col_start, problem.n_cols)))
        s = np.flatnonzero(problem.cell_g == p)
        own = bits[s].tolist() if numbers is None else [1 << x for x in numbers[s].tolist()]
        weigh = int.bit_count if weights is None else _weigher({x["label"]: x[name] for x in weights[p].as_py()})
        found = (search_dp if dp[p] else search_greedy)(rows, cols, list(zip(problem.ri[s].tolist(), problem.rj[s].tolist(), own, strict=True)), tile, weigh)
        for x, new in zip(done, found, strict=True):
            x[p] = int(new)
    return *done, np.where(dp, "dp", "greedy").astype(object)


def _weigher(weights: dict[int, int]):
    known: dict[int, int] = {}

    def weigh(labels: int) -> int:
        if labels not in known:
            known[labels] = sum(w for i, w in weights.items() if labels >> i & 1)
        return known[labels]

    return weigh


def sub_problems(cells: DataFrame, roi_bands: DataFrame, layouts: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(cells, bands) of the sub-layout of each tile of the layouts, as problems of their own for the same searchers.

    A tile's problem has the rows and columns of the initial grid that hold a region within the tile, numbered anew; its
    `gop` is gop * 10000 + row of the tile * 100 + its column (see tile_of), and all its cells have one label.
    """
    rows = roi_bands.where("axis = 'y'").join(layouts.select(*GOP, "row_mask"), GOP)
    rows = rows.select(*GOP, F.col("r").alias("ri"), F.expr("bit_count(row_mask & (shiftleft(1L, r) - 1))").alias("gr"))
    cols = roi_bands.where("axis = 'x'").join(layouts.select(*GOP, "col_mask"), GOP)
    cols = cols.select(*GOP, F.col("r").alias("rj"), F.expr("bit_count(col_mask & (shiftleft(1L, r) - 1))").alias("gc"))
    own = cells.join(rows, [*GOP, "ri"]).join(cols, [*GOP, "rj"])
    own = own.select("video", F.expr("gop * 10000 + gr * 100 + gc").alias("gop"), "ri", "rj", "xlo", "xhi", "ylo", "yhi", F.lit(1).cast("long").alias("labels"))
    of = Window.partitionBy(*GOP)
    place = lambda c: (F.dense_rank().over(of.orderBy(c)) - 1).cast("int").alias(c)
    own = own.select(*GOP, place("ri"), place("rj"), "xlo", "xhi", "ylo", "yhi", "labels")
    ends = [F.struct(F.lit(a).alias("axis"), F.col(r).alias("r"), F.col(lo).alias("lo"), F.col(hi).alias("hi")) for a, r, lo, hi in (("x", "rj", "xlo", "xhi"), ("y", "ri", "ylo", "yhi"))]
    return own, own.select(*GOP, F.explode(F.array(*ends)).alias("b")).select(*GOP, "b.*").distinct()


def tile_of(df: DataFrame) -> DataFrame:
    """A sub-problem's rows with the tile they belong to: video, gop, i, j."""
    return df.withColumns({"i": F.expr("cast(gop div 100 % 100 as int)"), "j": F.expr("cast(gop % 100 as int)"), "gop": F.expr("gop div 10000")})


def merged_tiles(cells: DataFrame, roi_bands: DataFrame, layouts: DataFrame) -> DataFrame:
    """ROI tiles of chosen layouts: video, gop, gr, gc, x, y, w, h, labels."""
    rows = roi_bands.where("axis = 'y'").join(layouts.select(*GOP, "row_mask"), GOP)
    rows = rows.select(*GOP, F.col("r").alias("ri"), F.expr("bit_count(row_mask & (shiftleft(1L, r) - 1))").alias("gr"), F.col("lo").alias("l"), F.col("hi").alias("u"))
    cols = roi_bands.where("axis = 'x'").join(layouts.select(*GOP, "col_mask"), GOP)
    cols = cols.select(*GOP, F.col("r").alias("rj"), F.expr("bit_count(col_mask & (shiftleft(1L, r) - 1))").alias("gc"), F.col("lo").alias("l"), F.col("hi").alias("u"))
    span = lambda d, g: d.withColumns({"glo": F.min("l").over(Window.partitionBy(*GOP, g)), "ghi": F.max("u").over(Window.partitionBy(*GOP, g))})
    rows = span(rows, "gr").select(*GOP, "ri", "gr", F.col("glo").alias("y"), (F.col("ghi") - F.col("glo")).alias("h"))
    cols = span(cols, "gc").select(*GOP, "rj", "gc", F.col("glo").alias("x"), (F.col("ghi") - F.col("glo")).alias("w"))
    joined = cells.select(*GOP, "ri", "rj", "labels").join(rows, [*GOP, "ri"]).join(cols, [*GOP, "rj"])
    return joined.groupBy(*GOP, "gr", "gc", "x", "y", "w", "h").agg(F.bit_or("labels").alias("labels"))
