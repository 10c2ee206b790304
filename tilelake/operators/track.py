"""Rounds of a track query: frames that it looks at, by intervals whose ends do not match one to one.

An interval of the first stride is decided by the frames in it and its two ends, so a scene is dealt by blocks of frames;
the frame where two blocks meet goes to both.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from tilelake.operators.gops import PATHS, ROWS, unrolled, whole_runs

#: Frames of a block, in intervals of the first stride.
INTERVALS = 30


def unmatched(key: np.ndarray, box: dict[str, np.ndarray], t: np.ndarray, s: int) -> np.ndarray:
    """Of the intervals t .. t + s (numbers of frames as in the sorted key) those in which an object of either end has not exactly one match."""
    span, ranges = [], []
    for at in (t, t + s):
        lo, hi = np.searchsorted(key, at, "left"), np.searchsorted(key, at, "right")
        ranges.append((lo, hi - lo))
    (alo, an), (blo, bn) = ranges
    pairs = an * bn
    span = np.repeat(np.arange(len(t)), pairs)
    k = np.arange(len(span)) - np.repeat(np.cumsum(pairs) - pairs, pairs)
    a, b = alo[span] + k // np.maximum(bn[span], 1), blo[span] + k % np.maximum(bn[span], 1)
    near = (box["label"][a] == box["label"][b]) & (box["label"][a] >= 0)
    near &= (np.abs(box["cx"][a] - box["cx"][b]) <= 2 * s) & (np.abs(box["cy"][a] - box["cy"][b]) <= 1)
    bad = np.zeros(len(t), bool)
    for (lo, n), side in (((alo, an), a), ((blo, bn), b)):
        own = np.repeat(np.arange(len(t)), n)
        row = lo[own] + np.arange(len(own)) - np.repeat(np.cumsum(n) - n, n)
        many = max(1, len(key))
        # An object is what has one id in a frame.
        objects, back = np.unique(own * many + box["object"][row], return_inverse=True)
        hit = np.searchsorted(objects, span[near] * many + box["object"][side[near]])
        bad[objects[np.bincount(hit, minlength=len(objects)) != 1] // many] = True
    return t[bad]


def rounds(scene: DataFrame, strides: tuple[int, ...]) -> DataFrame:
    """scene (boxes, or paths: video, frame, object_id, label, x, y, w, h) -> video, frame, round of the frames that are looked at."""
    first = strides[0]
    long = first * INTERVALS
    paths = "frames" in scene.columns
    names = ["video", "block", "frame", "object_id", "label", *"xywh", *(c for c in ("frames", "dx") if paths and c in scene.columns)]

    def run(batches):
        for table in whole_runs(batches, ("video", "block"), PATHS if paths else ROWS):
            all_ = {c: table.column(c).to_numpy() for c in names if c != "label"}
            all_["label"] = pc.fill_null(pc.dictionary_encode(table.column("label")).combine_chunks().indices, -1).to_numpy(zero_copy_only=False)
            if paths:
                all_ = unrolled(all_, all_["block"] * long, all_["block"] * long + long)
            video, block, frame, label = (all_[c] for c in ("video", "block", "frame", "label"))
            new = np.concatenate(([True], (video[1:] != video[:-1]) | (block[1:] != block[:-1])))
            number = np.cumsum(new) - 1
            # Frames of a block are numbered 0 .. long, with room between blocks.
            key = number * (2 * long) + frame - block * long
            # Boxes of a path come one after the other, and those of a frame are looked for by the key.
            order = np.argsort(key, kind="stable") if paths else slice(None)
            ids = np.unique(all_["object_id"], return_inverse=True)[1]
            x, y, w, h = (all_[c].astype(np.int64) for c in "xywh")
            box = {c: a[order] for c, a in (("label", label), ("object", ids), ("cx", 2 * x + w), ("cy", 2 * y + h))}
            key = key[order]
            busy = np.unique(key)
            ends = busy[busy % first == 0]
            at = ends % (2 * long)
            spans = np.unique(np.concatenate((ends[at < long], ends[at > 0] - first)))
            looked, when = [ends[at < long]], [np.ones((at < long).sum(), np.int32)]
            for k, s in enumerate(strides[:-1]):
                bad = unmatched(key, box, spans, s)
                middle = np.intersect1d(bad + s // 2, busy)
                looked.append(middle)
                when.append(np.full(len(middle), k + 2, np.int32))
                spans = np.concatenate((bad, bad + s // 2))
            out = np.concatenate(looked)
            begin = np.flatnonzero(new)[out // (2 * long)]
            yield pa.RecordBatch.from_arrays([pa.array(video[begin]), pa.array(block[begin] * long + out % (2 * long)), pa.array(np.concatenate(when))], ["video", "frame", "round"])

    # A block has the frames at both its ends.
    begin, end = F.floor((F.col("frame") - 1) / long), F.floor((F.col("frame") + F.col("frames") - 1 if paths else F.col("frame")) / long)
    boxes = scene.withColumn("block", F.explode(F.sequence(begin.cast("long"), end.cast("long"))))
    return boxes.repartition("video", "block").sortWithinPartitions("video", "block", "frame").select(names).mapInArrow(run, "video long, frame long, round int")
