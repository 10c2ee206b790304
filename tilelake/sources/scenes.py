"""Deterministic scenes of moving objects on the given tables: one row per object and frame.

The world is WIDE x HIGH blocks; a frame of scene E is 6 minutes of `events`, one of scene L a day of `lineitem`; a
group of pictures (GOP) is G frames. Everything is integer arithmetic, so that any SQL engine gives the same scene.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

WIDE, HIGH, G = 80, 45, 30
EVENT_LABELS = ["click", "error", "purchase", "signup", "view"]
PART_LABELS = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]


def with_gop(frames: DataFrame, g: int = G) -> DataFrame:
    """GOP number and position in it."""
    return frames.withColumns({"gop": F.expr(f"frame div {g}"), "pos": F.pmod("frame", F.lit(g)).cast("int")})


def label_bit(label: Column, labels: list[str]) -> Column:
    """1 shifted left by the label's place in the sorted list; labels not listed share one more bit."""
    place = F.array_position(F.array(*map(F.lit, labels)), label)
    return F.pow(F.lit(2), F.when(place > 0, place - 1).otherwise(len(labels))).cast("long")


def moved(paths: DataFrame) -> DataFrame:
    """The scene of some paths: a row for each object and frame. A path (video, frame, frames, object_id, label, bit, x, y,
    w, h) is an object from its first frame on; with dx, it moves by that in each frame, within the picture."""
    names = ["video", "gop", "object_id", "label", "bit", "x", "y", "w", "h"]
    rows = paths.withColumnsRenamed({"frame": "t0", "x": "x0"}).withColumn("frame", F.explode(F.expr("sequence(t0, t0 + frames - 1)")))
    x = f"cast(greatest(0, least({WIDE} - w, x0 + dx * (frame - t0))) as int)" if "dx" in paths.columns else "x0"
    return rows.withColumns({"gop": F.expr(f"frame div {G}"), "x": F.expr(x)}).select(names[0], "frame", *names[1:])


def event_scene(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scene E: video, frame, gop, object_id, label, bit, x, y, w, h."""
    return moved(event_paths(spark, sf_dir))


def event_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scene E before it is moved, a row for each event."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet").select(
        "event_id",
        "user_id",
        "event_type",
        F.round(F.col("value") * 100).cast("long").alias("ce"),
        F.expr("timestampdiff(MICROSECOND, timestamp_ntz'2024-01-01 00:00:00', ts) div 360000000").alias("t0"),
        (1 + F.get_json_object("props", "$.k").cast("int") % 12).alias("d"),
    )
    return events.withColumns({"w": F.expr("cast(3 + ce % 6 as int)"), "h": F.expr("cast(2 + (ce div 6) % 4 as int)")}).select(
        F.expr("user_id div 15").alias("video"),
        F.col("t0").alias("frame"),
        F.col("d").alias("frames"),
        F.col("event_id").alias("object_id"),
        F.col("event_type").alias("label"),
        label_bit(F.col("event_type"), EVENT_LABELS).alias("bit"),
        F.expr(f"(17 * user_id + 5 * event_id) % ({WIDE} - w)").alias("x"),
        F.expr("event_id % 3 - 1").alias("dx"),
        F.expr(f"cast((3 * (user_id % 15)) % ({HIGH} - h) as int)").alias("y"),
        "w",
        "h",
    )


def line_scene(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scene L, denser: video, frame, gop, object_id, label, bit, x, y, w, h. object_id is a hash of the whole row."""
    return moved(line_paths(spark, sf_dir))


def line_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Scene L before it is moved, a row for each line."""
    part = spark.read.parquet(f"{sf_dir}/part.parquet").select(F.col("p_partkey").alias("l_partkey"), "p_type")
    line = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    line = line.select("*", F.xxhash64(*line.columns).alias("object_id")).join(part, "l_partkey")
    line = line.withColumns(
        {
            "t0": F.expr("datediff(cast(l_shipdate as date), date'1995-01-01')").cast("long"),
            "w": F.expr("cast(2 + cast(round(100 * l_discount) as int) % 6 as int)"),
            "h": F.expr("cast(2 + cast(round(100 * l_tax) as int) % 4 as int)"),
        }
    )
    return line.select(
        F.col("l_suppkey").alias("video"),
        F.col("t0").alias("frame"),
        F.col("l_linenumber").alias("frames"),
        "object_id",
        F.col("p_type").alias("label"),
        label_bit(F.col("p_type"), PART_LABELS).alias("bit"),
        F.expr(f"cast((7 * l_partkey + l_orderkey) % ({WIDE} - w) as int)").alias("x"),
        F.expr(f"cast((9 * ((cast(l_quantity as int) - 1) div 10)) % ({HIGH} - h) as int)").alias("y"),
        "w",
        "h",
    )


def videos(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Cameras of scene E with their resolution: block size, width, height, class of resolution."""
    ids = spark.read.parquet(f"{sf_dir}/events.parquet").select(F.expr("user_id div 15").alias("video")).distinct()
    block = F.expr("element_at(array(24, 16, 48, 24), cast(video % 4 as int) + 1)")
    return ids.select("video", block.alias("block"), (block * WIDE).alias("width"), (block * HIGH).alias("height"))


def painter():
    """A function of a frame and its boxes (x, y, w, h, k), later ones on top, to its picture of HIGH x WIDE bytes."""
    import numpy as np

    cy, cx = np.mgrid[0:HIGH, 0:WIDE]
    # The flicker has a period of five frames.
    empty = [(64 + (7 * cx + 13 * cy) % 64 + (31 * cx + 17 * cy + f) % 5 - 2).astype(np.uint8) for f in range(5)]

    def paint(frame, boxes):
        luma = empty[101 * frame % 5].copy()
        for x, y, w, h, k in boxes:
            luma[y : y + h, x : x + w] = (150 + 20 * k) & 255
        return luma

    return paint


#: Videos that are painted and looked at together, and boxes that are made of paths at once.
VIDEOS, BOXES = 64, 200_000


class Pictures:
    """Pictures of paths, which are painted in the task that looks at them, so that none is moved or kept."""

    def __init__(self, paths: DataFrame):
        names = ["video", "frame", "frames", "object_id", *"xywh", *(c for c in ("dx",) if c in paths.columns)]
        self.paths = paths.select(*names, F.log2("bit").cast("int").alias("k"))

    def looked(self, look, schema: str) -> DataFrame:
        """Batches that look(pictures) yields. Pictures of some videos come frame by frame: a number of these videos, the frame,
        its videos and their pictures (one after the other); a video's frames come in one task, in order."""
        parts = int(self.paths.sparkSession.conf.get("spark.sql.shuffle.partitions"))
        videos = self.paths.agg(F.approx_count_distinct("video").alias("n")).first()["n"]
        group = F.pmod(F.xxhash64("video"), F.lit(-(-videos // (parts * VIDEOS)) or 1))
        dealt = self.paths.withColumn("group", group).repartition(parts, "video").sortWithinPartitions("group", "frame")
        return dealt.mapInArrow(lambda batches: look(painted(batches)), schema)


def painted(batches):
    """What Pictures gives to look at, of paths that are sorted by group and first frame."""
    import numpy as np

    from tilelake.operators import gops

    paint, keys = painter(), ("k", "h", "w", "y", "x", "object_id", "video", "frame")

    def frames(group, path, since, until):
        """Pictures of all frames from since to before until."""
        while since < until:
            to, ends = until, path["frame"] + path["frames"]
            while to - since > 1 and np.maximum(0, np.minimum(ends, to) - np.maximum(path["frame"], since)).sum() > BOXES:
                to = (since + to) // 2
            box = gops.unrolled(path, since, to - 1)
            order = np.lexsort([box[c] for c in keys])
            box = {c: box[c][order] for c in keys}
            starts = gops.runs(box["frame"])
            for a, b in zip(starts.tolist(), np.append(starts[1:], len(order)).tolist(), strict=True):
                frame, own = int(box["frame"][a]), box["video"][a:b]
                first = gops.runs(own)
                boxes = list(zip(*(box[c][a:b].tolist() for c in (*"xywh", "k")), strict=True))
                ends_of = [*first.tolist(), b - a]
                yield group, frame, own[first], np.stack([paint(frame, boxes[i:j]) for i, j in zip(ends_of, ends_of[1:])])  # noqa: B905, RUF007
            since = to

    group, held, since = None, None, None
    for batch in batches:
        path = {c: batch.column(c).to_numpy() for c in batch.schema.names}
        of = path.pop("group")
        start = gops.runs(of)
        for a, b in zip(start.tolist(), np.append(start[1:], len(of)).tolist(), strict=True):
            new = {c: x[a:b] for c, x in path.items()}
            if held is not None and of[a] != group:
                yield from frames(group, held, since, int((held["frame"] + held["frames"]).max(initial=since)))
                held = None
            if held is None:
                group, held, since = of[a], new, int(new["frame"][0])
            else:
                held = {c: np.concatenate((x, new[c])) for c, x in held.items()}
            # Paths that begin before the last one are all here.
            until = int(held["frame"].max())
            yield from frames(group, held, since, until)
            left = held["frame"] + held["frames"] > until
            held, since = {c: x[left] for c, x in held.items()}, until
    if held is not None:
        yield from frames(group, held, since, int((held["frame"] + held["frames"]).max(initial=since)))


def raster(scene: DataFrame, in_order: bool = False) -> DataFrame | Pictures:
    """(video, frame, luma BINARY of WIDE * HIGH): background, flicker, and boxes with later object ids on top; Pictures of paths.

    in_order: a video's frames come in one task, in order; boxes are dealt and sorted for that, before pictures are made of them.
    """
    import numpy as np
    import pyarrow as pa

    if "frames" in scene.columns:
        return Pictures(scene)

    boxes = scene.groupBy("video", "frame").agg(
        F.array_sort(F.collect_list(F.struct("object_id", "x", "y", "w", "h", F.log2("bit").cast("int").alias("k")))).alias("boxes")
    )

    if in_order:
        # A number, since lists of boxes are small for what is done with them and would be put together into few tasks.
        boxes = boxes.repartition(int(scene.sparkSession.conf.get("spark.sql.shuffle.partitions")), "video").sortWithinPartitions("video", "frame")

    def paint(batches):
        cy, cx = np.mgrid[0:HIGH, 0:WIDE]
        still = 64 + (7 * cx + 13 * cy) % 64
        for batch in batches:
            out = []
            for frame, own in zip(batch.column("frame").to_pylist(), batch.column("boxes").to_pylist(), strict=True):
                luma = still + (31 * cx + 17 * cy + 101 * frame) % 5 - 2
                for b in own:
                    luma[b["y"] : b["y"] + b["h"], b["x"] : b["x"] + b["w"]] = 150 + 20 * b["k"]
                out.append(luma.astype(np.uint8).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column("video"), batch.column("frame"), pa.array(out, pa.binary())], ["video", "frame", "luma"])

    return boxes.mapInArrow(paint, "video long, frame long, luma binary")
