"""What decoder, state and tile caches save on a workflow, simulated exactly; and the order-free lower bound."""

from __future__ import annotations

from collections import OrderedDict

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

KEY = ["video", "gop", "i", "j"]


class Caches:
    """One worker's caches. codec: decoders kept open; state: go on from a decoder's position; tile: raw pictures."""

    def __init__(self, codec: int = 0, tile: int = 0, state: bool = False):
        self.codec, self.tile, self.state = codec, tile, state
        self.decoders: OrderedDict = OrderedDict()
        self.tiles: OrderedDict = OrderedDict()
        self.opens = self.pictures = self.hits = self.resets = 0

    def access(self, key, pos: int) -> None:
        if self.tile and (key, pos) in self.tiles:
            self.tiles.move_to_end((key, pos))
            self.hits += 1
            return
        at = self.decoders.pop(key, None)
        if at is None:
            self.opens += 1
            start = 0
        elif self.state and pos > at:
            start = at + 1
        else:
            self.resets += 1
            start = 0
        self.pictures += pos - start + 1
        if self.codec:
            self.decoders[key] = pos
            while len(self.decoders) > self.codec:
                self.decoders.popitem(last=False)
        if self.tile:
            for p in range(start, pos + 1):
                self.tiles[key, p] = True
                self.tiles.move_to_end((key, p))
            while len(self.tiles) > self.tile:
                self.tiles.popitem(last=False)


def simulate_cache(workflow: DataFrame, workers: int = 1, codec: int = 0, tile: int = 0, state: bool = False) -> DataFrame:
    """workflow (video, gop, i, j, pos, rank) -> worker, opens, pictures, hits, resets.

    Each video's accesses are dealt to `workers` workers by rank, as a pool of threads takes them; a worker has caches of
    its own. A task goes through its workers one after the other, so memory is bounded by one worker's capacities.
    """

    def run(batches):
        now, caches, rows = None, None, []

        def note():
            rows.append((now, caches.opens, caches.pictures, caches.hits, caches.resets))

        for batch in batches:
            columns = [batch.column(c).to_pylist() for c in ("worker", *KEY, "pos")]
            for worker, *key, pos in zip(*columns, strict=True):
                if worker != now:
                    if caches:
                        note()
                    now, caches = worker, Caches(codec, tile, state)
                caches.access(tuple(key), pos)
        if caches:
            note()
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, pa.int64()) for c in zip(*rows, strict=True)], ["worker", "opens", "pictures", "hits", "resets"]
            )

    worker = (F.col("video") * workers + F.col("rank") % workers).cast("long").alias("worker")
    dealt = workflow.select(worker, "rank", *KEY, "pos").repartition("worker").sortWithinPartitions("worker", "rank")
    return dealt.mapInArrow(run, "worker long, opens long, pictures long, hits long, resets long")


def replay_coalesced(workflow: DataFrame) -> DataFrame:
    """Opens and pictures of a known workflow with one pass over each tile sequence."""
    return workflow.groupBy(*KEY).agg(F.max("pos").alias("last")).agg(
        F.count(F.lit(1)).alias("opens"), F.sum(F.col("last") + 1).alias("pictures")
    )
