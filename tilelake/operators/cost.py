"""Cost models: retrieval, access, detection, their calibration, bit rates and stage costs."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


@dataclass(frozen=True)
class Linear:
    """k * pixels + b, between low and high where they are set."""

    k: float
    b: float
    low: float | None = None
    high: float | None = None

    def of(self, pixels: Column) -> Column:
        value = pixels * self.k + self.b
        value = F.least(value, F.lit(self.high)) if self.high is not None else value
        return F.greatest(value, F.lit(self.low)) if self.low is not None else value


@dataclass(frozen=True)
class Retrieval:
    """Costs of opening a decoder, skipping a picture, decoding the one asked for, and closing."""

    init: Linear
    seek: Linear
    decode: Linear
    release: Linear

    def coefficients(self, g: int) -> Linear:
        """Mean cost of a random access in a GOP of g pictures: g / 2 - 1 pictures are skipped."""
        skipped = g / 2 - 1
        parts = (self.init, self.decode, self.release)
        return Linear(sum(p.k for p in parts) + skipped * self.seek.k, sum(p.b for p in parts) + skipped * self.seek.b)

    def access(self, position: Column, pixels: Column) -> Column:
        """Cost of the picture at a position that counts from 0."""
        return self.init.of(pixels) + position * self.seek.of(pixels) + self.decode.of(pixels) + self.release.of(pixels)


#: The example coefficients of the tests, with which K = 33 and B = 31 at 30 pictures.
EXAMPLE = Retrieval(Linear(1, 10), Linear(2, 1), Linear(3, 2), Linear(1, 5))
DETECTOR = Linear(2, 10, 50, 500)
SMALL_DETECTOR = Linear(1, 5, 20, 300)
#: What runs of queries are charged, whole numbers per block and per call: K = 118 and B = 102000 at 30 pictures, and
#: detectors between the cost of a small tile and that of a frame. Stand-ins: ratios between methods mean something, units do not.
RUN = Retrieval(Linear(50, 60_000), Linear(2, 500), Linear(30, 10_000), Linear(10, 25_000))
RUN_DETECTOR = Linear(100, 20_000, 30_000, 380_000)
RUN_SMALL_DETECTOR = Linear(40, 8_000, 12_000, 152_000)


def fit_linear(df: DataFrame, x: str, y: str, by: list[str] | None = None) -> DataFrame:
    """k, b and r2 of least squares, in one aggregation."""
    return df.groupBy(*(by or [])).agg(
        F.round(F.regr_slope(y, x), 6).alias("k"), F.round(F.regr_intercept(y, x), 6).alias("b"), F.round(F.regr_r2(y, x), 6).alias("r2")
    )


def allocate_bitrate(tiles: DataFrame, bitrate: float, frame_pixels: int) -> DataFrame:
    """A tile's share of the untiled bit rate is its share of the frame's pixels."""
    return tiles.withColumn("bits", F.round(F.lit(float(bitrate)) * F.col("w") * F.col("h") / frame_pixels, 6))


def stage_rollup(costs: DataFrame) -> DataFrame:
    """Costs by every grouping of method and stage, with what is grouped away as "all"."""
    return costs.cube("method", "stage").agg(F.sum("cost").alias("cost"), F.grouping_id().cast("int").alias("level")).select(
        F.coalesce("method", F.lit("all")).alias("method"), F.coalesce("stage", F.lit("all")).alias("stage"), "level", "cost"
    )


def speedup(costs: DataFrame, base: str) -> DataFrame:
    """Total cost of each method and how many times cheaper it is than `base`."""
    total = costs.groupBy("method").agg(F.sum("cost").alias("cost"))
    own = total.where(F.col("method") == base).select(F.col("cost").alias("base"))
    return total.crossJoin(F.broadcast(own)).select("method", "cost", F.round(F.col("base") / F.col("cost"), 6).alias("speedup"))
