"""Semantic index: tile appearance, pseudo-labels, class weights, representatives and score propagation."""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from tilelake.functions import vectors as V

EPSILON = 0.5
THETA = 0.6
#: Vectors that are sent to workers as they are (26 MB of 64 numbers); more of them are joined.
MOST_VECTORS = 100_000


def prototypes(embeddings: DataFrame) -> DataFrame:
    """label, proto: the vector of the smallest vec_id of each label."""
    v = V.doubles(F.col("embedding"))
    return embeddings.groupBy("label").agg(F.min_by(F.struct("vec_id", v.alias("v")), "vec_id").alias("m")).select("label", F.col("m.v").alias("proto"))


def representative_tiles(scene: DataFrame, cells: DataFrame) -> DataFrame:
    """For each ROI tile sequence the frame with most ROI area (ties: the first), and its largest object id."""
    inside = F.expr("xlo <= x and x + w <= xhi and ylo <= y and y + h <= yhi")
    per = scene.join(cells, ["video", "gop"]).where(inside).groupBy("video", "gop", "ri", "rj", "labels", "frame")
    per = per.agg(F.sum(F.col("w") * F.col("h")).alias("area"), F.max("object_id").alias("object_id"))
    best = F.max(F.struct("area", (-F.col("frame")).alias("f"), "object_id")).alias("m")
    return per.groupBy("video", "gop", "ri", "rj", "labels").agg(best).select(
        "video", "gop", "ri", "rj", "labels", (-F.col("m.f")).alias("frame"), F.col("m.area").alias("area"), F.col("m.object_id").alias("object_id")
    )


def tile_embeddings(tiles: DataFrame, embeddings: DataFrame, classes: int = 5, epsilon: float = EPSILON) -> DataFrame:
    """Appearance e of each tile: normalised sum of its classes' prototypes and epsilon times a vector of its object.

    A stand-in for an image network: the prototypes are a handful of rows and are broadcast; the objects' vectors are
    joined by vec_id.
    """
    n = embeddings.count()
    protos = prototypes(embeddings).where(F.col("label") < classes)
    each = tiles.withColumn("label", F.explode(F.sequence(F.lit(0), F.lit(classes - 1)))).where("getbit(labels, label) = 1")
    keys = [c for c in tiles.columns]
    # One list per tile and class count: at most `classes` vectors.
    summed = each.join(F.broadcast(protos), "label").groupBy(*keys).agg(F.array_sort(F.collect_list(F.struct("label", "proto"))).alias("parts"))
    noise = embeddings.select((F.col("vec_id") % n).alias("_k"), V.doubles(F.col("embedding")).alias("noise"))
    joined = summed.withColumn("_k", F.col("object_id") % n).join(noise, "_k")
    total = F.aggregate("parts", F.transform("noise", lambda x: x * epsilon), lambda s, p: V.added(s, p["proto"]))
    out = joined.select(*keys, total.alias("t")).withColumn("norm", V.norm(F.col("t")))
    return out.select(*keys, F.transform("t", lambda x: x / F.col("norm")).alias("e"))


def appearance(tiles: DataFrame, embeddings: DataFrame, classes: int = 5, epsilon: float = EPSILON) -> DataFrame:
    """tiles (with labels as bits, and object_id) with e, as tile_embeddings has it.

    The prototypes are `classes` vectors and go to the workers; the objects' vectors are joined by vec_id, and sums are
    made for many tiles at once.
    """
    n = embeddings.count()
    first = prototypes(embeddings).where(F.col("label") < classes).orderBy("label").collect()
    keys = list(tiles.columns)
    noise = embeddings.select((F.col("vec_id") % n).alias("_k"), V.doubles(F.col("embedding")).alias("_noise"))
    # Ids that are hashes may be negative.
    joined = tiles.withColumn("_k", F.pmod("object_id", F.lit(n))).join(noise, "_k").select(*keys, "_noise")
    protos = [(r["label"], r["proto"]) for r in first]

    def run(batches):
        import numpy as np

        for batch in batches:
            size = batch.num_rows
            total = epsilon * np.array(batch.column("_noise").flatten()).reshape(size, -1) if size else np.zeros((0, 1))
            bits = batch.column("labels").to_numpy()
            for label, proto in protos:
                total = total + (bits >> label & 1)[:, None] * np.array(proto) if size else total
            e = total / np.sqrt((total * total).sum(1, keepdims=True))
            lists = pa.ListArray.from_arrays(pa.array(np.arange(size + 1) * e.shape[1], pa.int32()), pa.array(e.ravel()))
            yield pa.RecordBatch.from_arrays([*(batch.column(c) for c in keys), lists], [*keys, "e"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in joined.schema if f.name != "_noise")
    return joined.mapInArrow(run, schema + ", e array<double>")


def looks(embeddings: DataFrame, classes: int = 5, epsilon: float = EPSILON, most: int = MOST_VECTORS):
    """What `appearance` does, for workers that hold all vectors (None if these are too many, or not one to each number)."""
    import numpy as np

    from tilelake.operators.gops import Looks

    n = embeddings.count()
    if not 0 < n <= most:
        return None
    got = embeddings.select((F.col("vec_id") % n).alias("k"), "embedding").toArrow().sort_by("k")
    if (got.column("k").to_numpy() != np.arange(n)).any():
        return None
    flat = got.column("embedding").combine_chunks().flatten().to_numpy(zero_copy_only=False)
    first = prototypes(embeddings).where(F.col("label") < classes).orderBy("label").collect()
    return Looks(flat.reshape(n, -1), [(r["label"], np.array(r["proto"])) for r in first], epsilon) if len(flat) % n == 0 else None


def pseudo_labels(tiles: DataFrame, theta: float = THETA) -> DataFrame:
    """video, gop, ri, rj, plabel: single-linkage classes of a GOP's tiles under cosine > theta.

    plabel is ri * 1000 + rj of the class's first tile. A GOP's tiles are one list, which the frame's size bounds.
    """
    lists = tiles.groupBy("video", "gop").agg(F.array_sort(F.collect_list(F.struct("ri", "rj", "e"))).alias("tiles"))

    def run(batches):
        import numpy as np

        for batch in batches:
            rows = []
            for video, gop, own in zip(*(batch.column(c).to_pylist() for c in ("video", "gop", "tiles")), strict=True):
                e = np.array([t["e"] for t in own])
                near = e @ e.T > theta
                root = list(range(len(own)))

                def find(i, root=root):
                    while root[i] != i:
                        root[i] = i = root[root[i]]
                    return i

                for i, j in zip(*np.nonzero(np.triu(near, 1)), strict=True):
                    a, b = find(int(i)), find(int(j))
                    root[max(a, b)] = min(a, b)
                for i, t in enumerate(own):
                    first = own[find(i)]
                    rows.append((video, gop, t["ri"], t["rj"], first["ri"] * 1000 + first["rj"]))
            columns = list(zip(*rows, strict=True)) or [[]] * 5
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(columns, kinds, strict=True)], ["video", "gop", "ri", "rj", "plabel"])

    return lists.mapInArrow(run, "video long, gop long, ri int, rj int, plabel int")


def choose_reps(vectors: DataFrame, n_reps: int) -> DataFrame:
    """rep_id, vec_id, v: farthest-point spread from the smallest id; ties go to the smaller id.

    One aggregate pass per representative over (vec_id, v, distance so far); the driver sees one row a pass.
    """
    spark = vectors.sparkSession
    state = vectors.select("vec_id", V.doubles(F.col("embedding")).alias("v")).cache()
    chosen = [state.orderBy("vec_id").first()]
    while len(chosen) < n_reps:
        far = F.array_min(F.array(*[F.round(V.l2(F.col("v"), F.array(*map(F.lit, c["v"]))), 9) for c in chosen] * (2 if len(chosen) == 1 else 1)))
        best = state.select("vec_id", "v", far.alias("far")).orderBy(F.desc("far"), "vec_id").first()
        chosen.append(best)
    state.unpersist()
    return spark.createDataFrame([(i, c["vec_id"], c["v"]) for i, c in enumerate(chosen)], "rep_id int, vec_id long, v array<double>")


def nearest_reps(vectors: DataFrame, reps: DataFrame, k: int) -> DataFrame:
    """vec_id, rep_id, dist, rank: the k representatives closest to each vector (ties: the smaller rep_id).

    Representatives are an index parameter of a set number, so they are one literal array and nothing is shuffled.
    """
    table = [(r["rep_id"], r["v"]) for r in reps.orderBy("rep_id").collect()]
    v = V.doubles(F.col("embedding"))
    each = F.array(*[F.struct(F.round(V.l2(F.col("v"), F.array(*map(F.lit, x))), 6).alias("dist"), F.lit(i).alias("rep_id")) for i, x in table])
    near = F.slice(F.array_sort(each), 1, k)
    out = vectors.select("vec_id", v.alias("v")).select("vec_id", F.posexplode(near).alias("rank", "n"))
    return out.select("vec_id", F.col("n.rep_id").alias("rep_id"), F.col("n.dist").alias("dist"), "rank")


def propagate(nearest: DataFrame, scores: DataFrame) -> DataFrame:
    """vec_id, score: scores of the closest representatives weighed by (beta - d) / alpha.

    beta is the sum of the distances and alpha that of beta - d. One representative gives its own score; where all
    distances are 0 the weights are equal.
    """
    joined = nearest.join(F.broadcast(scores), "rep_id")
    beta = F.sum("dist").over(Window.partitionBy("vec_id"))
    count = F.count(F.lit(1)).over(Window.partitionBy("vec_id"))
    weighed = joined.withColumns({"beta": beta, "n": count})
    alpha = F.col("beta") * (F.col("n") - 1)
    weight = F.when(alpha > 0, (F.col("beta") - F.col("dist")) / alpha).otherwise(1.0 / F.col("n"))
    return weighed.groupBy("vec_id").agg(F.round(F.sum(F.col("score") * weight), 6).alias("score"))


def workload_weights(v_hat: DataFrame) -> DataFrame:
    """Softmax of v_hat within each group (group, label, v_hat), shifted by the largest for stability."""
    w = Window.partitionBy("group")
    e = F.exp(F.col("v_hat") - F.max("v_hat").over(w))
    return v_hat.withColumn("e", e).select("group", "label", F.round(F.col("e") / F.sum("e").over(w), 6).alias("weight"))
