"""The index as a stream: a GOP is a tumbling window of event time, final once the watermark has passed its end."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilelake.operators import layout
from tilelake.sources.scenes import G

#: Seconds of a frame of scene E.
FRAME_SECONDS = 360


def boxes_stream(spark: SparkSession, path: str, schema) -> DataFrame:
    """Boxes (video, ts, frame, gop, bit, x, y, w, h) as they arrive, from a file source of Parquet."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", 1).parquet(path)


def closed_gops(boxes: DataFrame, late: str = "10 minutes", g: int = G) -> DataFrame:
    """Distinct boxes of each GOP, emitted once when the GOP is final; later rows of it are left out of the index."""
    span = f"{g * FRAME_SECONDS} seconds"
    return (
        boxes.withWatermark("ts", late)
        .groupBy(F.window("ts", span), "video", "gop")
        .agg(F.collect_set(F.struct("x", "y", "w", "h", "bit")).alias("boxes"))
        .select("video", "gop", F.explode("boxes").alias("b"))
        .select("video", "gop", "b.*")
    )


def start(boxes: DataFrame, out: str, checkpoint: str, **options):
    """Index each closed GOP: bands, best layout and its cost are appended to Parquet under `out`, once per batch id."""

    def build(batch: DataFrame, number: int) -> None:
        roi = layout.islands(batch)
        cells = layout.grid_cells(batch, roi)
        best = layout.search(layout.packed(cells, roi))
        best.write.mode("overwrite").parquet(f"{out}/batch={number}")

    return (
        closed_gops(boxes, **options)
        .writeStream.outputMode("append")
        .option("checkpointLocation", checkpoint)
        .foreachBatch(build)
        .trigger(availableNow=True)
        .start()
    )
