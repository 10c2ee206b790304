"""Queries on the semantic index, cost models, the four query types, baselines, caches and reports."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from tilelake import index as X
from tilelake import oracle_sql as S
from tilelake.functions import vectors as V
from tilelake.operators import cost, layout, roi, semantic, storage
from tilelake.plans import limit
from tilelake.plans.layout_queries import grid, grid_e
from tilelake.sources import scenes

QUERIES, ORACLES = {}, {}


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


def read(spark, d, name):
    return spark.read.parquet(f"{d}/{name}.parquet")


# ---- semantic index ----------------------------------------------------------------------------------------------

_REP = """rep AS (
  SELECT video, gop, ri, rj, labels, m.area AS area, -m.f AS frame, m.object_id AS object_id FROM (
    SELECT video, gop, ri, rj, labels, max({'area': area, 'f': -frame, 'object_id': object_id}) AS m FROM (
      SELECT s.video, s.gop, ri, rj, labels, frame, CAST(sum(w * h) AS BIGINT) AS area, max(object_id) AS object_id
      FROM scene s JOIN cells c ON c.video = s.video AND c.gop = s.gop AND xlo <= x AND x + w <= xhi AND ylo <= y AND y + h <= yhi
      GROUP BY ALL) GROUP BY ALL))"""
_EMBED = """protos AS (SELECT label, arg_min(CAST(embedding AS DOUBLE[]), vec_id) AS proto FROM embeddings GROUP BY label),
summed AS (
  SELECT r.*, [x + 0 FOR x IN list_transform(range(1, 65), lambda k: 0.5 * CAST(z.embedding[k] AS DOUBLE)
    + CASE WHEN labels & 1 > 0 THEN p0.proto[k] ELSE 0 END + CASE WHEN labels & 2 > 0 THEN p1.proto[k] ELSE 0 END
    + CASE WHEN labels & 4 > 0 THEN p2.proto[k] ELSE 0 END + CASE WHEN labels & 8 > 0 THEN p3.proto[k] ELSE 0 END
    + CASE WHEN labels & 16 > 0 THEN p4.proto[k] ELSE 0 END)] AS t
  FROM rep r JOIN embeddings z ON z.vec_id % (SELECT count(*) FROM embeddings) = r.object_id % (SELECT count(*) FROM embeddings)
  JOIN protos p0 ON p0.label = 0 JOIN protos p1 ON p1.label = 1 JOIN protos p2 ON p2.label = 2 JOIN protos p3 ON p3.label = 3 JOIN protos p4 ON p4.label = 4),
embedded AS (SELECT *, list_transform(t, lambda v: v / sqrt(list_dot_product(t, t))) AS e FROM summed)"""


@query(S.with_(*S.GRID_E, _REP, select="SELECT * FROM rep"))
def representative_tile(spark, d):
    scene = scenes.event_scene(spark, d)
    return semantic.representative_tiles(scene, grid(scene)[1])


def embedded(spark, d):
    return semantic.tile_embeddings(representative_tile(spark, d), read(spark, d, "embeddings"))


@query(S.with_(*S.GRID_E, _REP, _EMBED, select="SELECT video, gop, ri, rj, round(e[1], 5) AS first, round(e[64], 5) AS last, round(list_sum(e), 5) AS total FROM embedded"))
def sequence_embedding(spark, d):
    e = F.col("e")
    total = F.aggregate(e, F.lit(0.0), lambda s, x: s + x)
    return embedded(spark, d).select(
        "video", "gop", "ri", "rj", F.round(e[0], 5).alias("first"), F.round(e[63], 5).alias("last"), F.round(total, 5).alias("total")
    )


_PAIRS = """near AS (
  SELECT a.video, a.gop, a.ri * 1000 + a.rj AS u, b.ri * 1000 + b.rj AS v FROM embedded a JOIN embedded b
  ON a.video = b.video AND a.gop = b.gop AND (a.ri, a.rj) < (b.ri, b.rj) AND list_dot_product(a.e, b.e) > 0.6)"""


@query(S.with_(*S.GRID_E, _REP, _EMBED, _PAIRS, select="SELECT video, gop, count(*) AS pairs FROM near GROUP BY ALL"))
def cosine_pairs(spark, d):
    tiles = embedded(spark, d).select("video", "gop", (F.col("ri") * 1000 + F.col("rj")).alias("u"), "e")
    other = tiles.select("video", "gop", F.col("u").alias("v"), F.col("e").alias("f"))
    pairs = tiles.join(other, ["video", "gop"]).where((F.col("u") < F.col("v")) & (V.dot(F.col("e"), F.col("f")) > semantic.THETA))
    return pairs.groupBy("video", "gop").agg(F.count(F.lit(1)).alias("pairs"))


_LABELS = _PAIRS + """,
edges AS (SELECT video, gop, u, v FROM near UNION ALL SELECT video, gop, v, u FROM near),
reach AS (SELECT video, gop, ri * 1000 + rj AS id, ri * 1000 + rj AS root FROM embedded
  UNION SELECT e.video, e.gop, e.v, r.root FROM reach r JOIN edges e ON e.video = r.video AND e.gop = r.gop AND e.u = r.id),
plabels AS (SELECT video, gop, CAST(id // 1000 AS INT) AS ri, CAST(id % 1000 AS INT) AS rj, CAST(min(root) AS INT) AS plabel FROM reach GROUP BY ALL)"""


@query(S.with_(*S.GRID_E, _REP, _EMBED, _LABELS, select="SELECT * FROM plabels", recursive=True))
def pseudo_labels(spark, d):
    return semantic.pseudo_labels(embedded(spark, d))


@query(S.with_(*S.GRID_E, _REP, _EMBED, _LABELS, select="SELECT DISTINCT video, gop, plabel, round(1.0::DOUBLE / n, 6) AS weight FROM plabels JOIN (SELECT video, gop, count(DISTINCT plabel) AS n FROM plabels GROUP BY ALL) USING (video, gop)", recursive=True))
def uniform_weights(spark, d):
    own = semantic.pseudo_labels(embedded(spark, d)).select("video", "gop", "plabel").distinct()
    n = F.count(F.lit(1)).over(Window.partitionBy("video", "gop"))
    return own.withColumn("weight", F.round(1.0 / n, 6))


@query(S.with_(*S.GRID_E, select="SELECT video, gop, bit_or(labels) AS labels, CAST(bit_count(bit_or(labels)) AS INT) AS n FROM cells GROUP BY ALL"))
def label_union(spark, d):
    union = F.bit_or("labels")
    return grid_e(spark, d)[1].groupBy("video", "gop").agg(union.alias("labels"), F.bit_count(union).alias("n"))


def _fpf(steps: int) -> str:
    parts = ["v AS (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS v FROM embeddings)", "r0 AS (SELECT vec_id, v FROM v ORDER BY vec_id LIMIT 1)"]
    for k in range(1, steps):
        far = ", ".join(f"round(list_distance(v.v, (SELECT v FROM r{q})), 9)" for q in range(k))
        parts.append(f"r{k} AS (SELECT vec_id, v FROM (SELECT v.vec_id, v.v, least({far}, 1e9) AS far FROM v) ORDER BY far DESC, vec_id LIMIT 1)")
    parts.append("reps AS (" + " UNION ALL ".join(f"SELECT {k} AS rep_id, vec_id, v FROM r{k}" for k in range(steps)) + ")")
    return ",\n".join(parts)


N_REPS, CLOSEST = 4, 3


def reps_of(spark, d):
    return semantic.choose_reps(read(spark, d, "embeddings"), N_REPS)


@query(f"WITH {_fpf(N_REPS)} SELECT CAST(rep_id AS INT) AS rep_id, vec_id FROM reps")
def choose_reps(spark, d):
    return reps_of(spark, d).select("rep_id", "vec_id")


_NEAR = f"""{_fpf(N_REPS)},
nn AS (SELECT vec_id, rep_id, dist, CAST(k - 1 AS INT) AS rank FROM (
  SELECT v.vec_id, CAST(rep_id AS INT) AS rep_id, round(list_distance(v.v, reps.v), 6) AS dist,
    row_number() OVER (PARTITION BY v.vec_id ORDER BY round(list_distance(v.v, reps.v), 6), rep_id) AS k FROM v, reps) WHERE k <= {CLOSEST})"""


@query(f"WITH {_NEAR} SELECT * FROM nn")
def nearest_reps(spark, d):
    return semantic.nearest_reps(read(spark, d, "embeddings"), reps_of(spark, d), CLOSEST)


_SCORES = """scores AS (SELECT CAST(rep_id AS INT) AS rep_id, CAST(10 - e.label AS DOUBLE) AS score FROM reps JOIN embeddings e USING (vec_id)),
beta AS (SELECT vec_id, sum(dist) AS beta, count(*) AS n FROM nn GROUP BY ALL),
proxy AS (SELECT vec_id, round(sum(score * CASE WHEN beta > 0 THEN (beta - dist) / (beta * (n - 1)) ELSE 1.0 / n END), 6) AS score
  FROM nn JOIN beta USING (vec_id) JOIN scores USING (rep_id) GROUP BY ALL)"""


def proxies(spark, d):
    """Proxy score of each vector; a representative's own score is 10 minus its label."""
    emb, reps = read(spark, d, "embeddings"), reps_of(spark, d)
    scores = reps.join(emb.select("vec_id", "label"), "vec_id").select("rep_id", (10 - F.col("label")).cast("double").alias("score"))
    return semantic.propagate(semantic.nearest_reps(emb, reps, CLOSEST), scores)


@query(f"WITH {_NEAR}, {_SCORES} SELECT * FROM proxy")
def propagate(spark, d):
    return proxies(spark, d)


@query(f"WITH {_NEAR}, {_SCORES} SELECT vec_id, label FROM embeddings JOIN proxy USING (vec_id) WHERE score > 0")
def prune_zero(spark, d):
    keep = proxies(spark, d).where("score > 0")
    return read(spark, d, "embeddings").select("vec_id", "label").join(keep, "vec_id", "left_semi")


@query(f"WITH {_NEAR}, {_SCORES} SELECT round(corr(score, 10 - label), 6) AS correlation, count(*) AS n FROM embeddings JOIN proxy USING (vec_id)")
def proxy_quality(spark, d):
    both = proxies(spark, d).join(read(spark, d, "embeddings"), "vec_id")
    return both.agg(F.round(F.corr("score", 10 - F.col("label")), 6).alias("correlation"), F.count(F.lit(1)).alias("n"))


_HISTORY = """asked AS (SELECT event_type, count(*) AS queries FROM events GROUP BY ALL),
types(event_type, k) AS (VALUES ('click', 0), ('error', 1), ('purchase', 2), ('signup', 3), ('view', 4)),
raw AS (SELECT event_type, queries, CAST(rep_id AS INT) AS rep_id, CASE WHEN (e.label + k) % 5 = 0 THEN 2.0 ELSE CAST((e.label + k) % 2 AS DOUBLE) END AS s
  FROM asked JOIN types USING (event_type), reps JOIN embeddings e USING (vec_id)),
total AS (SELECT event_type, sum(s) AS t FROM raw GROUP BY ALL),
history AS (SELECT rep_id, round(sum(CASE WHEN t > 0 THEN queries * s / t ELSE 0 END), 6) AS v FROM raw JOIN total USING (event_type) GROUP BY ALL)"""


def history(spark, d):
    """v of each representative: what queries of the log have scored it, each query's scores summing to one."""
    asked = read(spark, d, "events").groupBy("event_type").agg(F.count(F.lit(1)).alias("queries"))
    k = F.array_position(F.array(*map(F.lit, scenes.EVENT_LABELS)), F.col("event_type")) - 1
    own = reps_of(spark, d).join(read(spark, d, "embeddings").select("vec_id", "label"), "vec_id").select("rep_id", "label")
    raw = asked.withColumn("k", k).crossJoin(F.broadcast(own))
    s = F.when((F.col("label") + F.col("k")) % 5 == 0, 2.0).otherwise(((F.col("label") + F.col("k")) % 2).cast("double"))
    t = F.sum("s").over(Window.partitionBy("event_type"))
    share = F.when(F.col("t") > 0, F.col("queries") * F.col("s") / F.col("t")).otherwise(0.0)
    return raw.withColumn("s", s).withColumn("t", t).groupBy("rep_id").agg(F.round(F.sum(share), 6).alias("v"))


@query(f"WITH {_fpf(N_REPS)}, {_HISTORY} SELECT * FROM history")
def rep_history(spark, d):
    return history(spark, d)


@query(f"""WITH {_NEAR}, {_HISTORY},
beta AS (SELECT vec_id, sum(dist) AS beta, count(*) AS n FROM nn GROUP BY ALL),
hat AS (SELECT vec_id, round(sum(v / 1000 * CASE WHEN beta > 0 THEN (beta - dist) / (beta * (n - 1)) ELSE 1.0 / n END), 6) AS v_hat
  FROM nn JOIN beta USING (vec_id) JOIN history USING (rep_id) GROUP BY ALL)
SELECT label % 2 AS "group", vec_id AS label, round(exp(v_hat - max(v_hat) OVER w) / sum(exp(v_hat)) OVER w * exp(max(v_hat) OVER w), 6) AS weight
FROM hat JOIN embeddings USING (vec_id) WINDOW w AS (PARTITION BY label % 2)""")
def workload_weights(spark, d):
    emb = read(spark, d, "embeddings")
    scores = history(spark, d).select("rep_id", (F.col("v") / 1000).alias("score"))
    hat = semantic.propagate(semantic.nearest_reps(emb, reps_of(spark, d), CLOSEST), scores)
    groups = emb.select("vec_id", (F.col("label") % 2).alias("group")).join(hat, "vec_id")
    return semantic.workload_weights(groups.select("group", F.col("vec_id").alias("label"), F.col("score").alias("v_hat")))


# ---- cost models and measures ------------------------------------------------------------------------------------


@query("SELECT CAST(1 + 14 * 2 + 3 + 1 AS DOUBLE) AS k, CAST(10 + 14 * 1 + 2 + 5 AS DOUBLE) AS b")
def retrieval_coeffs(spark, d):
    c = cost.EXAMPLE.coefficients(scenes.G)
    return spark.createDataFrame([(float(c.k), float(c.b))], "k double, b double")


_ACCESS = S.with_(*S.GRID_E, select="""SELECT s.video, CAST(sum((1 * a + 10) + (frame % 30) * (2 * a + 1) + (3 * a + 2) + (a + 5)) AS BIGINT) AS cost, count(*) AS accesses,
  round(avg(CAST(frame % 30 AS DOUBLE)), 6) AS position FROM (SELECT DISTINCT s.video, s.gop, frame, ri, rj, (xhi - xlo) * (yhi - ylo) AS a FROM scene s JOIN cells c
  ON c.video = s.video AND c.gop = s.gop AND xlo <= x AND x + w <= xhi AND ylo <= y AND y + h <= yhi) s GROUP BY ALL""")


def workflow(spark, d):
    """All tiles that hold an object, frame by frame: video, frame, gop, pos, i, j, pixels, hits, clicks, rank-free."""
    scene = scenes.event_scene(spark, d)
    cells = grid(scene)[1]
    inside = F.expr("xlo <= x and x + w <= xhi and ylo <= y and y + h <= yhi")
    placed = scene.join(cells.drop("labels"), ["video", "gop"]).where(inside)
    return placed.groupBy("video", "gop", "frame", F.col("ri").alias("i"), F.col("rj").alias("j"), F.expr("(xhi - xlo) * (yhi - ylo)").alias("pixels")).agg(
        F.count(F.lit(1)).alias("hits"), F.sum(F.expr("cast(label = 'click' as int)")).alias("clicks")
    ).withColumn("pos", F.expr(f"cast(frame % {scenes.G} as int)"))


@query(_ACCESS)
def access_cost(spark, d):
    w = workflow(spark, d)
    return w.groupBy("video").agg(
        F.sum(cost.EXAMPLE.access(F.col("pos"), F.col("pixels"))).cast("long").alias("cost"), F.count(F.lit(1)).alias("accesses"), F.round(F.avg("pos"), 6).alias("position")
    )


_TILE_FRAMES = """tile_frames AS (
  SELECT s.video, s.gop, frame, ri AS i, rj AS j, (xhi - xlo) * (yhi - ylo) AS pixels, count(*) AS hits, CAST(sum(CAST(label = 'click' AS INT)) AS BIGINT) AS clicks, CAST(frame % 30 AS INT) AS pos
  FROM scene s JOIN cells c ON c.video = s.video AND c.gop = s.gop AND xlo <= x AND x + w <= xhi AND ylo <= y AND y + h <= yhi GROUP BY ALL)"""


def on_tiles(select: str, *more: str) -> str:
    return S.with_(*S.GRID_E, _TILE_FRAMES, *more, select=select)


@query(on_tiles("SELECT pos, count(*) AS accesses, round(count(*) / sum(count(*)) OVER (), 6) AS share FROM tile_frames GROUP BY pos"))
def access_histogram(spark, d):
    by = workflow(spark, d).groupBy("pos").agg(F.count(F.lit(1)).alias("accesses"))
    return by.withColumn("share", F.round(F.col("accesses") / F.sum("accesses").over(Window.partitionBy()), 6))


@query(on_tiles("SELECT video, CAST(sum(greatest(least(2 * pixels + 10, 500), 50)) AS BIGINT) AS cost FROM tile_frames GROUP BY ALL"))
def detector_cost(spark, d):
    return workflow(spark, d).groupBy("video").agg(F.sum(cost.DETECTOR.of(F.col("pixels"))).cast("long").alias("cost"))


@query(on_tiles("SELECT video, round(regr_slope(33 * pixels + 31 + pos % 3, pixels), 6) AS k, round(regr_intercept(33 * pixels + 31 + pos % 3, pixels), 6) AS b, round(regr_r2(33 * pixels + 31 + pos % 3, pixels), 6) AS r2 FROM tile_frames GROUP BY ALL"))
def fit_linear(spark, d):
    timed = workflow(spark, d).withColumn("time", F.expr("33 * pixels + 31 + pos % 3"))
    return cost.fit_linear(timed, "pixels", "time", ["video"])


@query(on_tiles("SELECT video, round(avg(abs((33 * pixels + 31) - (pixels * (5 + 2 * pos) + 17 + pos)) / (pixels * (5 + 2 * pos) + 17 + pos)), 6) AS single, round(abs(sum(33 * pixels + 31) - sum(pixels * (5 + 2 * pos) + 17 + pos)) / sum(pixels * (5 + 2 * pos) + 17 + pos), 6) AS mean FROM tile_frames GROUP BY ALL"))
def cost_error(spark, d):
    """Relative error of the random-access model, of single accesses and of their sum."""
    real = cost.EXAMPLE.access(F.col("pos"), F.col("pixels"))
    guess = cost.EXAMPLE.coefficients(scenes.G).of(F.col("pixels"))
    return workflow(spark, d).groupBy("video").agg(
        F.round(F.avg(F.abs(guess - real) / real), 6).alias("single"), F.round(F.abs(F.sum(guess) - F.sum(real)) / F.sum(real), 6).alias("mean")
    )


@query(S.with_(*S.GRID_E, S.BANDS, select="SELECT r.video, r.gop, r.k AS i, c.k AS j, round(800000.0::DOUBLE * (c.hi - c.lo) * (r.hi - r.lo) / 3600, 6) AS bits FROM bands r JOIN bands c ON r.axis = 'y' AND c.axis = 'x' AND r.video = c.video AND r.gop = c.gop"))
def bitrate_alloc(spark, d):
    scene = scenes.event_scene(spark, d)
    tiles = layout.tiles(layout.bands(scene), grid(scene)[1])
    return cost.allocate_bitrate(tiles, 800_000, scenes.WIDE * scenes.HIGH).select("video", "gop", "i", "j", "bits")


# ---- query types ---------------------------------------------------------------------------------------------------

_FRAMES = """per_frame AS (SELECT video, frame, count(*) AS objects, CAST(sum(CAST(label = 'click' AS INT)) AS BIGINT) AS clicks FROM scene GROUP BY ALL)"""
#: Sampling order of frames: a fixed permutation, so that any engine takes the same sample.
_ORDER = "(frame * 7919 + video * 104729) % 100003"


def per_frame(spark, d):
    return scenes.event_scene(spark, d).groupBy("video", "frame").agg(
        F.count(F.lit(1)).alias("objects"), F.sum(F.expr("cast(label = 'click' as int)")).alias("clicks")
    )


@query(S.with_(S.SCENE_E, _FRAMES, select="SELECT video, count(*) AS frames, round(avg(CAST(clicks AS DOUBLE)), 6) AS mean FROM per_frame GROUP BY ALL"))
def agg_exact(spark, d):
    return per_frame(spark, d).groupBy("video").agg(F.count(F.lit(1)).alias("frames"), F.round(F.avg("clicks"), 6).alias("mean"))


def sampled(spark, d, n):
    """The first n occupied frames of each video in the sampling order."""
    w = Window.partitionBy("video").orderBy(F.expr(_ORDER), "frame")
    return per_frame(spark, d).withColumn("k", F.row_number().over(w)).where(F.col("k") <= n)


_SAMPLE = _FRAMES + f""",
sample AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY video ORDER BY {_ORDER}, frame) AS k FROM per_frame) WHERE k <= 500)"""


@query(S.with_(S.SCENE_E, _SAMPLE, select="SELECT video, count(*) AS n, round(avg(CAST(clicks AS DOUBLE)), 6) AS mean, round(1.96 * stddev_samp(clicks) / sqrt(count(*)), 6) AS half FROM sample GROUP BY ALL"))
def agg_sampled(spark, d):
    half = 1.96 * F.stddev_samp("clicks") / F.sqrt(F.count(F.lit(1)))
    return sampled(spark, d, 500).groupBy("video").agg(F.count(F.lit(1)).alias("n"), F.round(F.avg("clicks"), 6).alias("mean"), F.round(half, 6).alias("half"))


@query(S.with_(S.SCENE_E, _SAMPLE, select="""SELECT video, n, round(mc - c * (mo - m.all_mean), 6) AS mean, round(1.96 * sqrt(greatest(vc - c * c * vo, 0)) / sqrt(n), 6) AS half FROM (
  SELECT video, count(*) AS n, avg(CAST(clicks AS DOUBLE)) AS mc, avg(CAST(objects AS DOUBLE)) AS mo, var_samp(clicks) AS vc, var_samp(objects) AS vo,
    CASE WHEN var_samp(objects) > 0 THEN covar_samp(clicks, objects) / var_samp(objects) ELSE 0 END AS c FROM sample GROUP BY ALL)
  JOIN (SELECT video, avg(CAST(objects AS DOUBLE)) AS all_mean FROM per_frame GROUP BY ALL) m USING (video)"""))
def agg_control_variate(spark, d):
    """The proxy is the number of objects of any class, known for all frames; its mean over all corrects the sample."""
    every = per_frame(spark, d).groupBy("video").agg(F.avg("objects").alias("all_mean"))
    c = F.when(F.var_samp("objects") > 0, F.covar_samp("clicks", "objects") / F.var_samp("objects")).otherwise(0.0)
    some = sampled(spark, d, 500).groupBy("video").agg(
        F.count(F.lit(1)).alias("n"), F.avg("clicks").alias("mc"), F.avg("objects").alias("mo"), F.var_samp("clicks").alias("vc"), F.var_samp("objects").alias("vo"), c.alias("c")
    )
    half = 1.96 * F.sqrt(F.greatest(F.expr("vc - c * c * vo"), F.lit(0.0))) / F.sqrt("n")
    return some.join(every, "video").select("video", "n", F.round(F.expr("mc - c * (mo - all_mean)"), 6).alias("mean"), F.round(half, 6).alias("half"))


EXAMPLE_WANTED, EXAMPLE_COUNT, EXAMPLE_BATCH = 4, 2, 4
_EXAMPLE = f"""quarters AS (SELECT video, frame, CAST(2 * y + h >= {scenes.HIGH} AS INT) AS i, CAST(2 * x + w >= {scenes.WIDE} AS INT) AS j, count(*) AS proxy,
  CAST(sum(CAST(label = 'click' AS INT)) AS BIGINT) AS hits FROM scene GROUP BY ALL),
ranked AS MATERIALIZED (SELECT *, row_number() OVER (ORDER BY total DESC, video, frame) AS pos FROM (
  SELECT video, frame, sum(proxy) AS total, list(hits ORDER BY proxy DESC, i, j) AS hits FROM quarters GROUP BY ALL)),
needs AS (SELECT pos, len(hits) AS all_, list_sum(hits) >= {EXAMPLE_COUNT} AS ok,
  coalesce(list_min([k FOR k IN range(1, len(hits) + 1) IF list_sum(hits[1:k]) >= {EXAMPLE_COUNT}]), len(hits)) AS needed FROM ranked),
used AS (SELECT * FROM (SELECT *, sum(CAST(ok AS INT)) OVER (ORDER BY pos) AS oks FROM needs) WHERE oks < {EXAMPLE_WANTED} OR (oks = {EXAMPLE_WANTED} AND ok)),
steps AS (
  SELECT strict, 0 AS batches, 0 AS decoded, 0 AS inferred, 0 AS done, 0 AS last,
    CAST([] AS STRUCT(k INT, pos BIGINT, taken INT, found BIGINT, hits BIGINT[])[]) AS live, true AS going FROM (VALUES (0), (1)) v(strict)
  UNION ALL
  SELECT strict, batches + CAST(len(picked) > 0 AS INT), CAST(decoded + len(picked) AS INT),
    CAST(inferred + len([n FOR n IN range(1, len(picked) + 1) IF done + coalesce(list_sum(oks[1:n - 1]), 0) < {EXAMPLE_WANTED}]) AS INT),
    CAST(least({EXAMPLE_WANTED}, done + coalesce(list_sum(oks), 0)) AS INT), CAST(last + more AS INT),
    list_concat([{{'k': CAST(strict * (p.taken + 1) AS INT), 'pos': p.pos, 'taken': CAST(p.taken + 1 AS INT), 'found': p.found + p.hits[p.taken + 1], 'hits': p.hits}}
      FOR p IN picked IF p.found + p.hits[p.taken + 1] < {EXAMPLE_COUNT} AND p.taken + 1 < len(p.hits)], rest), len(picked) > 0
  FROM (SELECT *, [CAST(p.found + p.hits[p.taken + 1] >= {EXAMPLE_COUNT} AS INT) FOR p IN picked] AS oks FROM (
    SELECT *, every[1:{EXAMPLE_BATCH}] AS picked, every[{EXAMPLE_BATCH + 1}:] AS rest FROM (
      SELECT s.strict, s.batches, s.decoded, s.inferred, s.done, s.last, s.live, {EXAMPLE_BATCH} - len([1 FOR q IN s.live IF q.k = 0]) AS more,
        list_sort(list_concat(s.live, coalesce(list({{'k': 0, 'pos': r.pos, 'taken': 0, 'found': CAST(0 AS BIGINT), 'hits': r.hits}}) FILTER (r.pos IS NOT NULL), []))) AS every
      FROM steps s LEFT JOIN ranked r ON r.pos > s.last AND r.pos <= s.last + {EXAMPLE_BATCH} - len([1 FOR q IN s.live IF q.k = 0])
      WHERE s.going AND s.done < {EXAMPLE_WANTED} GROUP BY s.strict, s.batches, s.decoded, s.inferred, s.done, s.last, s.live)))),
ends AS (SELECT strict, max(batches) AS batches, max(decoded) AS decoded, max(inferred) AS inferred FROM steps GROUP BY strict),
example AS (SELECT CASE strict WHEN 1 THEN 'strict_row' ELSE 'row' END AS "order", batches, decoded, inferred FROM ends
  UNION ALL SELECT 'serial', sum(needed), sum(needed), sum(needed) FROM used
  UNION ALL SELECT 'column', sum((needed + {EXAMPLE_BATCH - 1}) // {EXAMPLE_BATCH}), sum(least(all_, (needed + {EXAMPLE_BATCH - 1}) // {EXAMPLE_BATCH} * {EXAMPLE_BATCH})), sum(needed) FROM used)"""


@query(S.with_(S.SCENE_E, _EXAMPLE, select='SELECT "order", CAST(coalesce(batches, 0) AS INT) AS batches, CAST(coalesce(decoded, 0) AS INT) AS decoded, CAST(coalesce(inferred, 0) AS INT) AS inferred, CAST(coalesce(decoded - inferred, 0) AS INT) AS wasted FROM example', recursive=True))
def limit_example(spark, d):
    """The worked example's query on scene E: four orders over frames of four tiles, the quarters of the picture, four frames
    with two clicks wanted, by batches of four. A tile's score is the number of its objects of any label."""
    # One pass and one shuffle: a frame's quarters are counted side by side, and listed as limit.queue lists tiles.
    own = F.expr(f"2 * cast(2 * y + h >= {scenes.HIGH} as int) + cast(2 * x + w >= {scenes.WIDE} as int)")
    sums = [F.count_if((F.col("q") == k) & c).alias(f"{n}{k}") for k in range(4) for n, c in (("n", F.lit(True)), ("h", F.col("label") == "click"))]
    frames = scenes.event_scene(spark, d).select("video", "frame", "label", own.alias("q")).groupBy("video", "frame").agg(*sums)
    held = F.filter(F.array(*[F.struct((-F.col(f"n{k}")).alias("p"), F.lit(k).alias("q"), F.col(f"h{k}").alias("hits")) for k in range(4)]), lambda x: x["p"] < 0)
    queue = frames.select("video", "frame", F.expr("n0 + n1 + n2 + n3").alias("total"), F.transform(F.array_sort(held), lambda x: x["hits"]).alias("hits"))
    pages = limit.Pages(X.keep(queue, X.Index(spark, X.folder(spark), X.Config()), "queue"))
    rows = []
    for order in ("column", "row", "serial", "strict_row"):
        r = limit.run_limit(pages, EXAMPLE_WANTED, EXAMPLE_COUNT, EXAMPLE_BATCH, order)
        rows.append((order, r.batches, r.decoded, r.inferred, r.wasted))
    return spark.createDataFrame(rows, "order string, batches int, decoded int, inferred int, wasted int")


@query(S.with_(S.SCENE_E, _FRAMES, select="SELECT video, frame, clicks FROM per_frame WHERE clicks >= 2"))
def select_exact(spark, d):
    return per_frame(spark, d).where("clicks >= 2").select("video", "frame", "clicks")


@query("SELECT d.lang, count(*) AS n, CAST(sum(l.quality) AS BIGINT) AS good, CAST(sum(l.toxic) AS BIGINT) AS toxic FROM documents d JOIN labels l USING (doc_id) GROUP BY ALL")
def select_labels_docs(spark, d):
    docs = read(spark, d, "documents").select("doc_id", "lang")
    return docs.join(read(spark, d, "labels"), "doc_id").groupBy("lang").agg(
        F.count(F.lit(1)).alias("n"), F.sum("quality").cast("long").alias("good"), F.sum("toxic").cast("long").alias("toxic")
    )


_TRACKS = """tracks AS (SELECT video, object_id, min(frame) AS first_frame, max(frame) AS last_frame, arg_max(x, frame) - arg_min(x, frame) AS dx FROM scene GROUP BY ALL)"""


@query(S.with_(S.SCENE_E, _TRACKS, select="SELECT video, object_id, first_frame, last_frame, dx FROM tracks WHERE dx >= 4"))
def track_exact(spark, d):
    """Objects that head right by four blocks or more."""
    tracks = scenes.event_scene(spark, d).groupBy("video", "object_id").agg(
        F.min("frame").alias("first_frame"), F.max("frame").alias("last_frame"), (F.max_by("x", "frame") - F.min_by("x", "frame")).alias("dx")
    )
    return tracks.where("dx >= 4")


# ---- operators around the methods ---------------------------------------------------------------------------------------


@query(S.with_(*S.GRID_E, select="SELECT s.video, s.object_id, count(DISTINCT (ri, rj)) AS tiles FROM scene s JOIN cells c ON c.video = s.video AND c.gop = s.gop AND x < xhi AND xlo < x + w AND y < yhi AND ylo < y + h GROUP BY ALL"))
def interval_join_tiles(spark, d):
    """Tiles that an object's boxes touch: equi join on the GOP, interval predicates beside it."""
    scene = scenes.event_scene(spark, d)
    touch = F.expr("x < xhi and xlo < x + w and y < yhi and ylo < y + h")
    joined = scene.join(grid(scene)[1].drop("labels"), ["video", "gop"]).where(touch)
    return joined.groupBy("video", "object_id").agg(F.countDistinct("ri", "rj").alias("tiles"))


@query(S.with_(S.SCENE_E, select="SELECT v.video, v.frame, g.gop AS latest FROM (SELECT DISTINCT video, frame FROM scene) v ASOF JOIN (SELECT video, gop, min(frame) AS since FROM scene GROUP BY ALL) g ON v.video = g.video AND v.frame >= g.since"))
def asof_layout(spark, d):
    """The latest layout (GOP) at or before each frame, by one window over both."""
    scene = scenes.event_scene(spark, d)
    layouts = scene.groupBy("video", "gop").agg(F.min("frame").alias("frame"))
    both = layouts.select("video", "frame", "gop", F.lit(0).alias("ask")).union(scene.select("video", "frame").distinct().select("video", "frame", F.lit(None).cast("long"), F.lit(1)))
    w = Window.partitionBy("video").orderBy("frame", "ask").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("latest", F.last("gop", ignorenulls=True).over(w)).where("ask = 1").select("video", "frame", "latest")


@query(on_tiles("SELECT video, gop, i, j FROM tile_frames EXCEPT SELECT video, gop, i, j FROM tile_frames WHERE clicks > 0"))
def set_waste_except(spark, d):
    """Tile sequences that a plain scan decodes and the query for clicks never needs."""
    keys = ["video", "gop", "i", "j"]
    w = workflow(spark, d)
    return w.select(*keys).subtract(w.where("clicks > 0").select(*keys))


@query(S.with_(S.SCENE_E, _FRAMES, select="SELECT video, frame, objects FROM (SELECT *, row_number() OVER (PARTITION BY video ORDER BY objects DESC, frame) AS k FROM per_frame) WHERE k <= 10"))
def topk_frames(spark, d):
    w = Window.partitionBy("video").orderBy(F.desc("objects"), "frame")
    return per_frame(spark, d).withColumn("k", F.row_number().over(w)).where("k <= 10").select("video", "frame", "objects")


@query("SELECT user_id, count(*) AS visits FROM (SELECT user_id, ts, lag(ts) OVER (PARTITION BY user_id ORDER BY ts) AS before FROM events) WHERE before IS NULL OR ts >= before + INTERVAL 6 HOURS GROUP BY ALL")
def session_visits(spark, d):
    """Visits of each user: sessions with gaps under six hours."""
    events = read(spark, d, "events").select("user_id", "ts")
    return events.groupBy("user_id", F.session_window("ts", "6 hours")).count().groupBy("user_id").agg(F.count(F.lit(1)).alias("visits"))


@query("SELECT event_type, CAST(sum(CAST(regexp_extract(props, '\"k\": *(\\d+)', 1) AS INT)) AS BIGINT) AS k FROM events GROUP BY ALL")
def json_props(spark, d):
    k = F.from_json("props", "k int")["k"]
    return read(spark, d, "events").groupBy("event_type").agg(F.sum(k).alias("k"))


@query()
def approx_distinct_objects(spark, d):
    return scenes.event_scene(spark, d).groupBy("video").agg(F.approx_count_distinct("object_id").alias("objects"))


@query("SELECT CAST(conv_id AS BIGINT) AS video, CAST(turn AS BIGINT) AS frame, length(text) AS chars, least(45, (length(text) + 79) // 80) AS rows_ FROM conversations")
def text_raster_rows(spark, d):
    """Text rasters: a turn is a frame of 80 columns, cut at 45 rows."""
    n = F.length("text")
    return read(spark, d, "conversations").select(
        F.col("conv_id").cast("long").alias("video"), F.col("turn").cast("long").alias("frame"), n.cast("long").alias("chars"), F.least(F.lit(45), F.expr("(length(text) + 79) div 80")).cast("long").alias("rows_")
    )


# ---- pixels ----------------------------------------------------------------------------------------------------------


def _roi(method):
    def run(spark, d):
        scene = scenes.event_scene(spark, d)
        rois = roi.extract_rois(scenes.raster(scenes.event_paths(spark, d), in_order=True), method, in_order=True)
        # Two measures read the regions; they are found once.
        return roi.fidelity(X.keep(rois, X.Index(spark, X.folder(spark), X.Config()), "rois"), scene)

    return run


QUERIES |= {f"roi_{m}": _roi(m) for m in roi.METHODS}


@query("SELECT 0 AS wrong")
def codec_roundtrip(spark, d):
    """Frames that differ after being cut into tiles of the fine grid, encoded, decoded and stitched."""
    scene = scenes.event_scene(spark, d)
    tiles = layout.tiles(layout.bands(scene), grid(scene)[1])
    return storage.roundtrip(scene, tiles).agg(F.sum("wrong").cast("int").alias("wrong"))


@query()
def storage_delta(spark, d):
    """Bytes of the tiled and the untiled stream of each video, both lossless, and their relative difference."""
    scene = scenes.event_scene(spark, d)
    tiles = layout.tiles(layout.bands(scene), grid(scene)[1])
    both = storage.tiled_bytes(scene, tiles).groupBy("video").agg(F.sum("tiled").alias("tiled"), F.sum("untiled").alias("untiled"))
    return both.withColumn("delta", F.round(F.col("tiled") / F.col("untiled") - 1, 6))
