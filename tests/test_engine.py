import itertools
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from tilelake import registry
from tilelake.operators import cost, layout, roi, semantic, storage
from tilelake.operators.cache import Caches
from tilelake.plans import limit

SMALL = "/root/testdata/sf0.001"
COST = lambda labels, area: labels * (area + 1000)


def random_grid(rng):
    rows, cols = ([(3 * k, 3 * k + rng.randint(1, 3)) for k in range(rng.randint(1, 4))] for _ in "rc")
    places = list(itertools.product(range(len(rows)), range(len(cols))))
    cells = [(r, c, rng.randint(1, 7)) for r, c in rng.sample(places, rng.randint(1, len(places)))]
    return rows, cols, cells


def brute(rows, cols, cells, cost_of):
    def groups(n, mask):
        out, first = [], 0
        for k in range(n):
            if k == n - 1 or mask >> k & 1:
                out.append((first, k))
                first = k + 1
        return out

    return min(
        layout.layout_cost(rows, cols, cells, groups(len(rows), a), groups(len(cols), b), cost_of)
        for a in range(1 << (len(rows) - 1))
        for b in range(1 << (len(cols) - 1))
    )


@pytest.mark.parametrize("base", [1, 30, 1000])
def test_dp_is_optimal_and_greedy_is_not_below(base):
    rng = random.Random(base)
    cost_of = lambda labels, area: labels * (area + base)
    for _ in range(150):
        grid = random_grid(rng)
        best = brute(*grid, cost_of)
        assert layout.search_dp(*grid, cost_of)[0] == best
        assert layout.search_greedy(*grid, cost_of)[0] >= best


def test_worked_layout():
    """ROI rows of 10 (2 and 4 of 4) and ROI columns of 20 (1, 3, 4 of 4), two clusters."""
    rows, cols = [(10, 20), (30, 40)], [(0, 20), (40, 60), (60, 80)]
    cells = [(0, 0, 1), (1, 1, 1), (1, 2, 2)]
    for b, twice in ((1000, 600 + 3 * 1000), (3000, 2400 + 2 * 3000)):
        cost_of = lambda labels, area, b=b: labels * (area + b)
        assert layout.search_dp(rows, cols, cells, cost_of)[0] == twice == brute(rows, cols, cells, cost_of)
    assert layout.search_greedy(rows, cols, cells, lambda n, a: n * (a + 3000))[0] == 8400


def test_limit_orders():
    counts = [(k, list(map(int, x))) for k, x in enumerate(["2000", "1100", "0200", "1010", "2000", "0000"])]
    run = {o: limit.run_limit(counts, 4, 2, 4, o) for o in ("serial", "column", "row", "strict_row")}
    assert {o: (r.decoded, r.inferred, r.wasted) for o, r in run.items()} == {
        "serial": (8, 8, 0), "column": (16, 8, 8), "row": (8, 8, 0), "strict_row": (8, 8, 0)
    }
    assert run["row"].frames == [0, 1, 2, 4] and run["serial"].frames == [0, 1, 2, 3]


@pytest.mark.parametrize(
    ("keys", "expected"),
    [("ABAAA", [(5, 21), (2, 21), (2, 19), (2, 12)]), ("ABCAA", [(5, 21), (3, 21), (3, 19), (3, 16)])],
)
def test_caches(keys, expected):
    for flags, want in zip([{}, {"codec": 9}, {"codec": 9, "state": True}, {"codec": 9, "state": True, "tile": 99}], expected, strict=True):
        caches = Caches(**flags)
        for key, pos in zip(keys, (1, 5, 5, 3, 2), strict=True):
            caches.access(key, pos)
        assert (caches.opens, caches.pictures) == want


def test_codec_and_psnr():
    rng = np.random.default_rng(1)
    pictures = rng.integers(0, 256, (5, 9, 7)).astype(np.uint8)
    assert (storage.decode(storage.encode(pictures, 0, 0)) == pictures).all()
    assert (storage.decode(storage.encode(pictures, 0, 0), 2) == pictures[:3]).all()
    assert len(storage.encode(np.zeros((3, 9, 7), np.uint8), 0, 0, 500)) == 500
    assert storage.psnr(np.zeros((4, 4)), np.full((4, 4), 5)) == pytest.approx(34.1514, abs=1e-4)


def test_merge_boxes():
    near, far = [(0, 0, 6, 8), (20, 0, 6, 8)], [(0, 0, 6, 8), (21, 0, 6, 8)]
    assert len(roi.merge_boxes(near)) == 1 and len(roi.merge_boxes(far)) == 2
    chain = [(0, 0, 6, 8), (20, 0, 6, 8), (40, 0, 6, 8)]
    assert len(roi.merge_boxes(chain)) == 1 and len(roi.merge_boxes(chain, transitive=False)) == 2


def test_components():
    mask = np.zeros((5, 6), bool)
    mask[0, 0] = mask[1, 1] = mask[3, 3] = mask[3, 4] = mask[0, 5] = True
    assert roi.mask_to_boxes(mask) == [(0, 0, 2, 2), (3, 3, 2, 1)]


def test_costs(spark):
    c = cost.EXAMPLE.coefficients(30)
    assert (c.k, c.b) == (33, 31)
    rows = spark.createDataFrame([(5,), (100,), (1000,)], "p long")
    assert [r[0] for r in rows.select(cost.DETECTOR.of(F.col("p"))).collect()] == [50, 210, 500]
    fit = cost.fit_linear(rows.withColumn("t", F.expr("3 * p + 7")), "p", "t").first()
    assert (fit.k, fit.b, fit.r2) == (3, 7, 1)


def test_propagation(spark):
    nearest = spark.createDataFrame([(0, 0, 1.0), (0, 1, 2.0), (0, 2, 3.0), (1, 0, 2.0), (2, 0, 0.0), (2, 1, 0.0)], "vec_id long, rep_id int, dist double")
    scores = spark.createDataFrame([(0, 4.0), (1, 0.0), (2, 1.0)], "rep_id int, score double")
    got = {r.vec_id: r.score for r in semantic.propagate(nearest, scores).collect()}
    assert got == {0: round(23 / 12, 6), 1: 4.0, 2: 2.0}


def test_softmax(spark):
    v = spark.createDataFrame([(0, 0, 0.0), (0, 1, float(np.log(3)))], '`group` int, label int, v_hat double')
    assert sorted(r.weight for r in semantic.workload_weights(v).collect()) == [0.25, 0.75]


def test_bands_tile_the_axes(spark):
    from tilelake.sources import scenes

    bands = layout.bands(scenes.event_scene(spark, SMALL))
    sums = bands.groupBy("video", "gop", "axis").agg(F.sum(F.expr("hi - lo")).alias("s"), F.min("lo").alias("l"), F.max("hi").alias("h"))
    assert {(r.axis, r.s, r.l, r.h) for r in sums.collect()} == {("x", 80, 0, 80), ("y", 45, 0, 45)}


@pytest.mark.parametrize("name", ["axis_bands", "layout_exhaustive", "layout_dp", "pseudo_labels", "propagate", "stage_rollup", "limit_serial", "agg_control_variate", "asof_layout", "codec_roundtrip", "cache_none"])
def test_oracles(spark, name):
    import glob
    import os

    import duckdb

    con = duckdb.connect()
    for f in glob.glob(f"{SMALL}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    got = registry.queries()[name](spark, SMALL)
    want = con.sql(f"SELECT {', '.join(chr(34) + c + chr(34) for c in got.columns)} FROM ({registry.oracles()[name]})").fetchall()
    assert sorted(map(tuple, got.collect()), key=str) == sorted(want, key=str)


def con_of(folder):
    import glob
    import os

    import duckdb

    con = duckdb.connect()
    for f in glob.glob(f"{folder}/*.parquet"):
        con.sql(f"CREATE VIEW {os.path.basename(f)[:-8]} AS SELECT * FROM '{f}'")
    return con


def test_index_queries_agree_with_sql(spark):
    """What reads the index: one build, then each query against its SQL."""
    con = con_of(SMALL)
    for name in ("layout_pseudo", "layout_workload", "tile_proxies", "aggregate_query", "limit_column", "select_recall_target", "track_query", "cache_unbounded", "sublayout_search", "stage_costs"):
        got = registry.queries()[name](spark, SMALL)
        want = con.sql(f"SELECT {', '.join(chr(34) + c + chr(34) for c in got.columns)} FROM ({registry.oracles()[name]})").fetchall()
        assert sorted(map(tuple, got.collect()), key=str) == sorted(want, key=str), name


def test_order_of_the_runs(spark):
    """Our index is cheaper than frames with embeddings, and they than scanning all; sub-tiles save detection.

    The tile store's place is not asserted: its scan grows with the video while samples do not, and these are short.
    """
    costs = {r.method: r.cost for r in registry.queries()["speedup"](spark, SMALL).collect()}
    assert costs["tile-index"] < costs["frame-embedding"] < costs["exact"]
    assert costs["tile-store-parallel"] < costs["tile-store"]
    sub = {(r.detector, r.input): r.cost for r in registry.queries()["sublayout_report"](spark, SMALL).collect()}
    assert all(sub[m, "sub-tiles"] < sub[m, "tiles"] for m in ("large", "small"))


def test_weighted_search():
    """Heavier labels get cheaper tiles: the search minimises the weighted cost, as enumeration does."""
    rng = random.Random(8)
    for _ in range(100):
        rows, cols, cells = random_grid(rng)
        weights = {k: rng.randint(1, 9) for k in range(3)}
        weigh = layout._weigher(weights)
        cost_of = lambda w, area: w * (area + 30)
        plain = [(r, c, labels) for r, c, labels in cells]

        def groups(n, mask):
            out, first = [], 0
            for k in range(n):
                if k == n - 1 or mask >> k & 1:
                    out.append((first, k))
                    first = k + 1
            return out

        all_ = [
            (layout.layout_cost(rows, cols, plain, groups(len(rows), a), groups(len(cols), b), cost_of, weigh), a, b)
            for a in range(1 << (len(rows) - 1))
            for b in range(1 << (len(cols) - 1))
        ]
        assert layout.search_dp(rows, cols, plain, cost_of, weigh) == min(all_)
        assert layout.search_greedy(rows, cols, plain, cost_of, weigh)[0] >= min(all_)[0]


def test_queue_pages(spark):
    """Pages by key give the queue's frames in order, however small a page is."""
    tiles = spark.createDataFrame([(v, f, 0, j, (v * f * j) % 7, j % 2) for v in range(3) for f in range(20) for j in range(3)], "video long, frame long, i int, j int, proxy long, hits long")
    queue = limit.queue(tiles)
    want = [(r.video, r.frame) for r in queue.orderBy(F.desc("total"), "video", "frame").collect()]
    pages = limit.Pages(queue, page=7)
    assert [k for k, _ in pages] == want and [k for k, _ in pages] == want


def test_frame_difference_in_sql(spark):
    rng = np.random.default_rng(3)
    video = rng.integers(0, 60, (5, 4, 6))
    cells = [(0, f, x, y, int(video[f, y, x])) for f in range(5) for y in range(4) for x in range(6)]
    rows = roi.frame_difference_cells(spark.createDataFrame(cells, "video long, frame long, cx int, cy int, luma int"))
    got = {(r.frame, r.cx, r.cy) for r in rows.collect()}
    model, want = roi.FrameDifference(), set()
    for f in range(5):
        ys, xs = np.nonzero(model.foreground(video[f], f))
        want |= {(f, int(x), int(y)) for y, x in zip(ys, xs, strict=True)}
    assert got == want


@pytest.mark.parametrize("make", [roi.TwoPoint, roi.Mixture, roi.SampleBased])
def test_subtractors_find_a_moving_object(make):
    """A bright box over a flickering background is found where it is, and little else is."""
    rng, model, hits, others = np.random.default_rng(5), make(), 0, 0
    for f in range(40):
        picture = 80 + rng.integers(-2, 3, (20, 30))
        x = f % 24
        if f >= 10:
            picture[8:12, x : x + 5] = 180
        mask = model.foreground(picture, f)
        if f >= 10:
            hits += mask[8:12, x : x + 5].mean()
            mask[8:12, x : x + 5] = False
            others += mask.mean()
    assert hits / 30 > 0.8 and others / 30 < 0.05


def video_of(kind, rng, frames=100, shape=(20, 30)):
    """A video of bytes: boxes over a flicker, one that stands still for long, or noise alone."""
    still, out = rng.integers(40, 200, shape), []
    for f in range(frames):
        picture = still + rng.integers(-3, 4, shape) if kind != "noise" else rng.integers(0, 256, shape)
        if kind == "moving":
            picture[8:12, f % 24 : f % 24 + 5] = 250
        if kind == "standing" and f > 5:
            picture[3:9, 4:14] = 5
        out.append(np.clip(picture, 0, 255).astype(np.uint8))
    return out


def seeded(y, x, frame, salt):
    h = (x * 73856093) ^ (y * 19349663) ^ (frame * 83492791) ^ (salt * 2654435761)
    h = ((h ^ (h >> 13)) * 1274126177) >> 8
    return h & 0xFFFF


def in_step(model, videos, rng, first=0):
    """Marks of each video's frames, where the subtractor sees some of the videos in each frame, and the frames that it saw."""
    rows, out = {}, {v: [] for v in range(len(videos))}
    for f in range(len(videos[0])):
        here = [v for v in range(len(videos)) if rng.random() < 0.8]
        if here:
            at = np.array([rows.setdefault(v, len(rows)) for v in here])
            marks = model.foreground(np.stack([videos[v][f] for v in here]), first + f, at)
            for v, m in zip(here, marks, strict=True):
                out[v].append((f, m))
    return out


def test_two_point_of_many_videos_block_by_block():
    """Videos in step, some missing in some frames, give what the rule gives for each block of each video alone."""
    rng = np.random.default_rng(8)
    videos = [video_of(k, rng, shape=(6, 15)) for k in ("moving", "standing", "noise")]
    for v, seen in in_step(roi.TwoPoint(adopt=20), videos, rng, -30).items():
        pair, run = None, np.zeros((6, 15), int)
        for f, marks in seen:
            luma = videos[v][f].astype(int)
            pair = [luma.copy(), luma.copy()] if pair is None else pair
            for y, x in np.ndindex(6, 15):
                far = [abs(int(p[y, x]) - int(luma[y, x])) for p in pair]
                out, near = min(far) > 15, int(far[1] < far[0])
                run[y, x] = run[y, x] + 1 if out else 0
                assert marks[y, x] == out
                if not out and seeded(y, x, f - 30, 1) % 16 == 0:
                    pair[near][y, x] = luma[y, x]
                if run[y, x] >= 20:
                    pair[1 - near][y, x] = luma[y, x]


@pytest.mark.parametrize("share", [0.7, 0.97, 0.0])
def test_mixture_of_many_videos_mode_by_mode(share):
    """Trying a block's heaviest mode first gives, to the last bit, what going through all modes of all blocks of each video gives."""
    rng = np.random.default_rng(9)
    videos = [video_of(k, rng, 60, (7, 11)) for k in ("moving", "standing", "noise", "moving")]
    model, rows = roi.Mixture(share=share), {}
    for v, seen in in_step(model, videos, rng).items():
        mean = var = weight = None
        for f, marks in seen:
            x = videos[v][f].astype(float).ravel()
            if mean is None:
                mean, var, weight = np.repeat(x[None], 3, 0), np.full((3, x.size), 36.0), np.zeros((3, x.size))
                weight[0] = 1.0
            want, mean, var, weight = model.learned(x, mean, var, weight)
            assert (marks.ravel() == want).all()
        rows[weight.tobytes()] = v
    assert {w.tobytes() for w in model.weight[:4]} == set(rows)


def test_samples_of_many_videos_block_by_block():
    """Videos in step, some missing in some frames, give what the rule gives for each block of each video alone."""
    rng, high, wide, n = np.random.default_rng(10), 6, 15, 7
    videos = [video_of(k, rng, 60, (high, wide)) for k in ("moving", "standing", "noise")]
    for v, seen in in_step(roi.SampleBased(samples=n, every=3), videos, rng, -20).items():
        held = None
        for f, marks in seen:
            luma = videos[v][f].astype(int)
            if held is None:
                at = lambda y, x, s: (min(max(y + seeded(y, x, s, 2) % 3 - 1, 0), high - 1), min(max(x + seeded(y, x, s, 3) % 3 - 1, 0), wide - 1))
                held = {(y, x): [luma[at(y, x, s)] for s in range(n)] for y, x in np.ndindex(high, wide)}
            out = {p: sum(abs(s - luma[p]) <= 20 for s in held[p]) < 2 for p in held}
            assert all(marks[p] == out[p] for p in held)
            slot = {p: seeded(*p, f - 20, 4) % n for p in held}
            for p in (p for p in held if not out[p] and seeded(*p, f - 20, 5) % 3 == 0):
                held[p][slot[p]] = luma[p]
            for y, x in (p for p in held if not out[p] and seeded(*p, f - 20, 6) % 3 == 0):
                step = seeded(y, x, f - 20, 7) % 9
                to = min(max(y + step // 3 - 1, 0), high - 1), min(max(x + step % 3 - 1, 0), wide - 1)
                held[to][slot[y, x]] = luma[y, x]


def test_one_index_at_a_time(spark, monkeypatch):
    """Stage costs of another class keep one index at a time: it and its tables are gone before the next is built."""
    import os

    from tilelake import index as X
    from tilelake.plans import index_queries as Q

    roots, build = [], X.build

    def watched(scene, embeddings, root, *more):
        assert not any(os.path.exists(r.removeprefix("file://")) for r in roots)
        roots.append(root)
        return build(scene, embeddings, root, *more)

    monkeypatch.setattr(X, "build", watched)
    before = dict(X._BUILT)
    got = Q.QUERIES["stage_costs_view"](spark, SMALL).collect()
    assert len(roots) == 3 and before == X._BUILT and not os.path.exists(roots[-1].removeprefix("file://"))
    monkeypatch.undo()
    want = Q.run_aggregate(spark, SMALL, lambda grid: X.index_of(spark, SMALL, Q.config_of(grid), "e", "view"))
    assert sorted(map(tuple, got)) == sorted(map(tuple, want.collect())) and len(got) > 10


def test_boxes_of_many_pictures():
    """Components and merged boxes of many pictures at once are those of a flood fill and of merge_boxes, picture by picture."""
    rng = np.random.default_rng(4)
    marks = rng.random((40, 18, 25)) < np.linspace(0, 0.6, 40)[:, None, None]
    marks[-1] = True
    for theta in (None, 0.4, 2.0):
        of, *box = roi.boxes_of(marks, theta)
        want = []
        for k, mask in enumerate(marks):
            left, boxes = {(int(y), int(x)) for y, x in np.argwhere(mask)}, []
            while left:
                part = [min(left)]
                left.discard(part[0])
                for y, x in part:
                    near = {(y + a, x + b) for a in (-1, 0, 1) for b in (-1, 0, 1)} & left
                    left -= near
                    part += near
                ys, xs = zip(*part, strict=True)
                if len(part) >= 2:
                    boxes.append((min(xs), min(ys), max(xs) - min(xs) + 1, max(ys) - min(ys) + 1))
            want += [(k, *b) for b in (boxes if theta is None else roi.merge_boxes(boxes, theta))]
        assert list(zip(of.tolist(), *(c.tolist() for c in box), strict=True)) == [tuple(map(int, r)) for r in want]


@pytest.mark.parametrize("boxes", [7, 200_000])
def test_pictures_painted_where_they_are_looked_at(spark, monkeypatch, boxes):
    """Regions of paths, long ones and overlapping ones too, are those of pictures of their scene; no picture is moved."""
    from tilelake.sources import scenes

    rng = np.random.default_rng(6)
    rows = [(v, int(rng.integers(-9, 60)), int(rng.choice([1, 3, 40])), o % 17, 1 << int(rng.integers(0, 7)), int(rng.integers(0, 70)), int(rng.integers(-1, 2)), int(rng.integers(0, 38)), 5, 4) for v in range(6) for o in range(25)]
    paths = spark.createDataFrame(rows, "video long, frame long, frames int, object_id long, bit long, x int, dx int, y int, w int, h int").withColumn("label", F.lit("a"))
    import pyarrow as pa

    names = ["video", "frame", "frames", "object_id", "x", "dx", "y", "w", "h", "k"]
    own = sorted(((r.video, r.frame, r.frames, r.object_id, r.x, r.dx, r.y, r.w, r.h, int(np.log2(r.bit))) for r in paths.collect()), key=lambda r: (r[0] % 2, r[1]))
    batch = pa.table({n: [r[k] for r in own] for k, n in enumerate(names)} | {"group": [r[0] % 2 for r in own]})
    monkeypatch.setattr(scenes, "BOXES", boxes)
    got = {(int(v), f): p.tobytes() for _, f, videos, luma in scenes.painted(batch.to_batches(11)) for v, p in zip(videos, luma, strict=True)}
    want = {(r.video, r.frame): bytes(r.luma) for r in scenes.raster(scenes.moved(paths)).collect()}
    assert got == want
    found = roi.extract_rois(scenes.raster(paths, in_order=True), "two_point", in_order=True)
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, roi.extract_rois(scenes.raster(scenes.moved(paths)), "two_point").collect()))
    assert "luma" not in found._jdf.queryExecution().optimizedPlan().toString()


def test_plans_have_no_cartesian_product(spark):
    plan = registry.queries()["layout_exhaustive"](spark, SMALL)._jdf.queryExecution().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan


def test_stream_equals_batch(spark, tmp_path):
    from tilelake.sources import scenes
    from tilelake.streaming import index

    boxes = scenes.event_scene(spark, SMALL).where("gop < 12")
    stamped = boxes.select("video", "frame", "gop", "bit", "x", "y", "w", "h", F.expr("timestamp_seconds(1704067200 + frame * 360)").alias("ts"))
    cut = [0, 120, 240, 10_000]
    for lo, hi in itertools.pairwise(cut):
        stamped.where(f"frame >= {lo} and frame < {hi}").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    closer = stamped.limit(1).withColumns({"gop": F.lit(99).cast("long"), "ts": F.expr("timestamp_seconds(1704067200 + 99 * 30 * 360)")})
    closer.coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = index.boxes_stream(spark, str(tmp_path / "in"), stamped.schema)
    index.start(stream, str(tmp_path / "out"), str(tmp_path / "log"), late="1 minute").awaitTermination()
    got = spark.read.parquet(str(tmp_path / "out"))
    roi_bands = layout.islands(boxes)
    cells = layout.grid_cells(boxes, roi_bands)
    want = {(r.video, r.gop, r.cost) for r in layout.search(layout.packed(cells, roi_bands)).collect()}
    assert {(r.video, r.gop, r.cost) for r in got.collect()} == want


def test_layouts_of_many_gops_at_once():
    """The cheapest layout of each GOP with its ties, and the dearest one's cost, as enumeration has them."""
    from tilelake.operators import gops

    rng = random.Random(4)
    for _ in range(60):
        rows, cols, _ = random_grid(rng)
        tables = np.array([[[rng.choice((0, 1, 2, 3, 4)) for _ in cols] for _ in rows] for _ in range(3)])
        tables[:, 0, 0] = 1
        cost_of = lambda weight, area: weight * (area + 30)
        got = gops.cheapest(*(np.array([x] * 3) for x in (rows, cols)), tables, cost_of, most=True)
        for k, table in enumerate(tables.tolist()):
            cells = [(r, c, x) for r, line in enumerate(table) for c, x in enumerate(line) if x]
            assert tuple(int(x[k]) for x in got[:3]) == layout.search_dp(rows, cols, cells, cost_of)
            assert -got[3][k] == brute(rows, cols, cells, lambda w, a: -cost_of(w, a))


def test_index_in_one_pass(spark, tmp_path):
    """One pass over the scene gives what the operators give table by table, and each look is embedded once."""
    from tilelake import index
    from tilelake.sources import scenes

    scene, embeddings = scenes.event_scene(spark, SMALL), spark.read.parquet(f"{SMALL}/embeddings.parquet")
    one = index.build(scene, embeddings, f"file://{tmp_path}/one")
    other = index.build(scene, embeddings, f"file://{tmp_path}/other", weights=lambda i: index.uniform_weights(i.plabels))
    for name in ("bands", "cells", "plabels", "pcells", "layouts", "tiles", "seen"):
        columns = getattr(other, name).columns
        assert sorted(map(tuple, getattr(one, name).select(columns).collect())) == sorted(map(tuple, getattr(other, name).collect())), name
    assert one.vectors.count() == one.seen.select("labels", "look").distinct().count() < one.seen.count() == one.neighbours.count()


@pytest.mark.parametrize("name", ["spanning_candidates", "adjusted_tiles", "strategy_choice", "aggregate_accuracy", "select_accuracy", "sublayout_attach"])
def test_plans_that_do_not_grow(spark, name):
    """The rows of the SQL, without a row for each layout (2 to the number of gaps)."""
    got = registry.queries()[name](spark, SMALL)
    want = con_of(SMALL).sql(f"SELECT {', '.join(chr(34) + c + chr(34) for c in got.columns)} FROM ({registry.oracles()[name]})").fetchall()
    assert sorted(map(tuple, got.collect()), key=str) == sorted(want, key=str)
    assert "explode(sequence(0, (shiftleft(1" not in got._jdf.queryExecution().optimizedPlan().toString()


def test_strict_row_with_many_frames():
    """A frame's second tile comes after all first ones; tens of thousands of frames in play do not slow a batch down."""
    import time

    began = time.time()
    columns = [((0, k), [0, 1, 1] if k % 2 else [0, 2]) for k in range(40_000)]
    r = limit.run_limit(columns, 1000, 2, 1, "strict_row")
    assert (r.decoded, r.inferred, r.batches) == (41_999, 41_999, 41_999) and r.frames[:2] == [(0, 0), (0, 2)]
    assert time.time() - began < 20


def test_track_rounds_at_the_ends_of_blocks(spark):
    """Against the SQL, with intervals that meet at and cross the ends of blocks of frames, below 0 too."""
    import duckdb

    from tilelake.operators import track
    from tilelake.plans import index_queries as Q

    rng = random.Random(2)
    rows = [(v, f, v * 1000 + o, rng.choice("ab"), f % 3 + 9 * o, 2 * o, 3, 2) for v in range(2) for f in range(-130, 260) for o in range(3) if rng.random() < 0.6]
    scene = spark.createDataFrame(rows, "video long, frame long, object_id long, label string, x int, y int, w int, h int").where("frame >= 0 or video = 1")
    got = {tuple(r) for r in track.rounds(scene.where("frame >= 0"), Q.STRIDES).collect()}
    con = duckdb.connect()
    con.register("scene", scene.where("frame >= 0").toArrow())
    assert got == set(con.sql(f"WITH {Q._TRACK} SELECT video, frame, CAST(round AS INT) FROM looked").fetchall()) and len({r[2] for r in got}) == 3
    below = {tuple(r) for r in track.rounds(scene.withColumn("frame", F.col("frame") + 240), Q.STRIDES).collect()}
    assert {(v, f - 240, r) for v, f, r in below} == {tuple(r) for r in track.rounds(scene, Q.STRIDES).collect()}


def test_regions_without_moving_pictures(spark):
    """Boxes are dealt by video before they are painted: the regions are the same and no picture is shuffled."""
    from tilelake.sources import scenes

    scene = scenes.event_scene(spark, SMALL).where("frame < 300")
    got = roi.extract_rois(scenes.raster(scene, in_order=True), "two_point", in_order=True)
    want = roi.extract_rois(scenes.raster(scene), "two_point")
    assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))
    plan = got._jdf.queryExecution().optimizedPlan().toString()
    assert plan.index("paint") < plan.index("RepartitionByExpression")


@pytest.mark.parametrize("step", [0, 1, 7])
def test_limit_example_reads_events(spark, tmp_path, step):
    """The four orders over a given table and its SQL: with all events, with one click in seven, and with none, where the
    frames run out before enough are found."""
    events = spark.read.parquet(f"{SMALL}/events.parquet")
    kind = F.when((F.col("event_type") == "click") & ((F.col("event_id") % step != 0) if step else F.lit(False)), "view").otherwise(F.col("event_type"))
    if step == 1:
        kind = F.when(F.col("event_type") == "click", "view").otherwise(F.col("event_type"))
    events.where("user_id < 4 or user_id > 15" if step else "true").withColumn("event_type", kind).coalesce(1).write.parquet(str(tmp_path / "events.parquet"))
    got = registry.queries()["limit_example"](spark, str(tmp_path))
    import duckdb

    con = duckdb.connect()
    con.sql(f"CREATE VIEW events AS SELECT * FROM '{tmp_path}/events.parquet/*.parquet'")
    want = con.sql(f"SELECT {', '.join(chr(34) + c + chr(34) for c in got.columns)} FROM ({registry.oracles()['limit_example']})").fetchall()
    assert sorted(map(tuple, got.collect())) == sorted(want) and len(want) == 4


def test_codec_without_moving_pictures(spark):
    """Sizes and round trips with pictures made where they are used are those of the store, and no picture is shuffled."""
    from tilelake.plans.layout_queries import grid
    from tilelake.sources import scenes

    scene = scenes.event_scene(spark, SMALL).where("frame < 200")
    tiles = layout.tiles(layout.bands(scene), grid(scene)[1])
    frames = scenes.raster(scene).withColumn("gop", F.expr(f"frame div {scenes.G}"))
    store = storage.encode_tiles(frames, tiles)
    want = {tuple(r) for r in store.groupBy("video", "gop").agg(F.sum("n_bytes")).collect()}
    got = storage.tiled_bytes(scene, tiles)
    assert {(r.video, r.gop, r.tiled) for r in got.collect()} == want and "luma" not in got._jdf.queryExecution().optimizedPlan().toString()
    whole = {(r.video, r.frame): bytes(r.luma) for r in frames.collect()}
    paint = scenes.painter()
    for r in scene.groupBy("video", "frame").agg(F.array_sort(F.collect_list(F.struct("object_id", "x", "y", "w", "h", F.log2("bit").cast("int").alias("k")))).alias("b")).collect():
        assert paint(r.frame, [tuple(b)[1:] for b in r.b]).tobytes() == whole[r.video, r.frame]
    assert storage.roundtrip(scene, tiles).agg(F.sum("wrong")).first()[0] == 0
    # A tile that is missing leaves its frames wrong.
    assert storage.roundtrip(scene, tiles.where("i > 0")).agg(F.sum("wrong")).first()[0] == len(whole)


@pytest.mark.parametrize("shift", [0, -100])
def test_paths_become_boxes_where_they_are_used(spark, shift):
    """GOPs and rounds of paths are those of their boxes, on both sides of frame 0 too, and no row per frame is shuffled."""
    from tilelake.operators import gops, track
    from tilelake.plans import index_queries as Q
    from tilelake.sources import scenes

    for make in (scenes.event_paths, scenes.line_paths):
        paths = make(spark, SMALL).where("frame < 300").withColumn("frame", F.col("frame") + shift)
        boxes = scenes.moved(paths)
        got, want = (gops.index_gops(s, "click", None, 0.6, "tiles", 1, 1000).drop("spent") for s in (paths, boxes))
        assert sorted(map(repr, got.collect())) == sorted(map(repr, want.collect()))
        plan = got._jdf.queryExecution().optimizedPlan().toString()
        assert plan.count("explode") == 1 and "div 30" in plan
        got, want = (track.rounds(s, Q.STRIDES) for s in (paths, boxes))
        assert sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


@pytest.mark.parametrize("how", ["dp", "greedy", "auto"])
def test_many_problems_at_once(how):
    """Searches of many GOPs give what each alone gives: by bits, by numbers, by weights, and by numbers beyond 62."""
    import pyarrow as pa

    from tilelake.operators import gops

    rng = random.Random(6)
    for far in (0, 60):
        grids = [random_grid(rng) for _ in range(40)]
        side = lambda ends: [{"r": k, "lo": lo, "hi": hi} for k, (lo, hi) in enumerate(ends)]
        cells = [[{"ri": r, "rj": c, "label": x + far * (k % 2), "labels": x} for r, c, x in g[2]] for k, g in enumerate(grids)]
        batch = pa.RecordBatch.from_pydict({"rows": [side(g[0]) for g in grids], "cols": [side(g[1]) for g in grids], "cells": cells})
        weights = [[{"label": n, "weight": rng.randint(1, 9)} for n in {x["label"] for x in own}] for own in cells]
        problem, flat = gops.problems(batch)
        one = layout.search_greedy if how == "greedy" else layout.search_dp
        got = [list(zip(*layout.solved(problem, *x, COST, how, weights=w)[:3], strict=True)) for x, w in (((None, flat["labels"]), None), ((flat["label"], None), None), ((flat["label"], None), pa.array(weights)))]
        for k, (rows, cols, own) in enumerate(grids):
            numbers = [(r, c, 1 << x["label"]) for (r, c, _), x in zip(own, cells[k], strict=True)]
            weigh = lambda labels, k=k: sum(x["weight"] for x in weights[k] if labels >> x["label"] & 1)
            assert [g[k] for g in got] == [one(rows, cols, own, COST), one(rows, cols, numbers, COST), one(rows, cols, numbers, COST, weigh)]


def test_tiles_as_problems_of_their_own(spark):
    """Sub-layouts within tiles are those of the problems that the operator makes of them, tile by tile."""
    from tilelake.plans import index_queries as Q

    index = Q.index_e(spark, SMALL)
    cells, bands = layout.sub_problems(index.pcells, index.bands, index.layouts)
    want = layout.tile_of(layout.search(layout.packed(cells, bands), cost_of=Q.detector_of(cost.RUN_DETECTOR))).drop("searcher")
    got = Q.sub_layouts(spark, SMALL)
    assert got.columns == want.columns and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect()))


def test_mixed_weights_are_those_of_each_mix(spark):
    """All mixes of a workload at once, each look embedded once, weigh labels as each mix alone does."""
    from tilelake.plans import index_queries as Q

    index = Q.index_e(spark, SMALL)
    got = Q.mixed_weights(index, spark.read.parquet(f"{SMALL}/embeddings.parquet"), (0, 5)).select("video", "gop", F.explode("weights").alias("w")).select("video", "gop", "w.*")
    for mix in (0, 5):
        want = Q.workload(index, ("click",) * mix + ("view",) * (10 - mix))
        assert {(r.video, r.gop, r.label, r[f"w{mix}"]) for r in got.collect()} == {tuple(r) for r in want.select("video", "gop", "label", "weight").collect()}


def test_costs_with_the_frames_asked_for(spark):
    """Stage costs summed up by frame are those of the kept tiles in the frames asked for, and the fine grid has no vectors."""
    import os

    from tilelake.plans import index_queries as Q

    tiles = Q.online_scores(Q.index_e(spark, SMALL).seen)
    asked = Q.stopped(tiles.withColumn("p", F.expr("proxy div 1000"))).select("video", "frame")
    kept = tiles.where("proxy > 0").join(asked, ["video", "frame"])
    want = kept.agg(F.sum(cost.RUN.access(F.col("pos"), F.col("pixels"))).cast("long"), F.sum(cost.RUN_DETECTOR.of(F.col("pixels"))).cast("long"), F.count(F.lit(1))).first()
    assert {r.stage: (r.cost, r.tiles) for r in Q.charged("x", tiles).collect()} == {"decode": (want[0], want[2]), "detect": (want[1], want[2])}
    assert {(r.cost, r.tiles) for r in Q.charged("x", tiles.where("proxy < 0")).collect()} == {(None, 0)}
    fine = Q.index_e(spark, SMALL, "fine")
    assert fine.seen.count() and os.listdir(fine.root.removeprefix("file://")) == ["gops"]


def test_index_lists_as_records(spark):
    """A GOP's lists as records in binaries, one value a GOP, hold what nested lists hold, and a look is made once."""
    import numpy as np

    from tilelake.operators import gops
    from tilelake.sources import scenes

    looks = gops.Looks(np.arange(12.0).reshape(4, 3) % 5 - 1, [(0, np.array([1.0, 0, 0])), (1, np.array([0, 1.0, 0]))], 0.5)
    labels, objects = np.array([1, 2, 1, 3, 1]), np.array([-3, 5, 1, 2, 5])
    made, own = looks.of(labels, objects)
    assert np.array_equal(made[own], looks(labels, objects)) and len(made) == 3 and len(looks.of(labels[:2], objects[:2])[0]) == 3
    paths = scenes.event_paths(spark, SMALL)
    nested = gops.index_gops(paths, "click", None, 0.6, "tiles", 1, 1000)
    raw = gops.index_gops(paths, "click", None, 0.6, "tiles", 1, 1000, vectors=7)
    assert {f.name for f in raw.schema if f.dataType.simpleString() == "binary"} == set(gops.FIELDS)
    for c in gops.FIELDS:
        want = nested.select("video", "gop", F.explode(c).alias("x")).select("video", "gop", "x.*")
        got = gops.listed(raw, c)
        assert got.columns == want.columns and sorted(map(tuple, got.collect())) == sorted(map(tuple, want.collect())), c
    met = raw.select(F.inline("met")).groupBy("labels", "look").agg(F.min("id"))
    seen = gops.listed(raw, "seen").groupBy("labels", F.pmod("object_id", F.lit(7)).alias("look"))
    assert sorted(map(tuple, met.collect())) == sorted(map(tuple, seen.agg(F.min(F.expr("video * 1000000000 + frame * 10000 + i * 100 + j"))).collect()))


def test_cells_in_tiles_without_shuffles(spark):
    """Cells are counted where their GOP is read."""
    got = registry.queries()["sublayout_attach"](spark, SMALL)
    assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()


def test_frames_where_their_gop_is_read(spark):
    """The queue of a limit query and stage costs are those of the operators over tiles, and the queue is not shuffled."""
    from tilelake import index as X
    from tilelake.plans import index_queries as Q
    from tilelake.plans import limit

    index, fine = Q.index_e(spark, SMALL), Q.index_e(spark, SMALL, "fine")
    got = Q.frame_queue(index)
    assert "Exchange" not in got._jdf.queryExecution().executedPlan().toString()
    want = limit.queue(X.proxies(index).select("video", "frame", "i", "j", "proxy", F.col("clicks").alias("hits")))
    rows = lambda df: sorted((r.video, r.frame, r.total, tuple(r.hits)) for r in df.collect())
    assert rows(got) == rows(want)
    for one, tiles in ((index, X.proxies(index)), (fine, Q.online_scores(fine.seen))):
        assert sorted(map(tuple, Q.charged_frames("x", one).collect())) == sorted(map(tuple, Q.charged("x", tiles).collect()))
        assert not [p for p in (Q.charged_frames("x", one)._jdf.queryExecution().executedPlan().toString(),) if "Window" in p]
