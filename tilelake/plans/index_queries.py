"""Queries that read the built index: layouts on pseudo-labels, proxies, the query types, runs of methods, sub-layouts."""

from __future__ import annotations

from pyspark.sql import Window
from pyspark.sql import functions as F

from tilelake import index as X
from tilelake import oracle_sql as S
from tilelake.operators import cache, cost, gops, layout, semantic, track
from tilelake.plans import limit
from tilelake.sources import scenes

QUERIES, ORACLES = {}, {}
CONFIG = X.Config()
GOP, TILE = X.GOP, X.TILE


def query(sql: str | None = None):
    def add(f):
        QUERIES[f.__name__] = f
        if sql:
            ORACLES[f.__name__] = sql
        return f

    return add


SEARCH = S.search(CONFIG.k, CONFIG.b, cells="pcells")
#: The index in SQL: tiles of the layout on pseudo-labels, in frames, with proxies; and the same of untiled frames.
TILED = (*S.PSEUDO, SEARCH, S.tiles(), S.seen("ptiles", "tf"), S.embed("tf", "etf"), S.proxies("etf", "px", CONFIG.n_reps))
WHOLE = (
    S.SCENE_E,
    "wtiles AS (SELECT DISTINCT video, gop, 0 AS i, 0 AS j, 0 AS x, 0 AS y, 80 AS w, 45 AS h FROM scene)",
    S.seen("wtiles", "wf"), S.embed("wf", "ewf"), S.proxies("ewf", "wx", CONFIG.n_reps),
)


def on_index(select: str, *more: str) -> str:
    return S.with_(*TILED, *more, select=select, recursive=True)


def config_of(grid: str, classes: int = CONFIG.classes):
    """Of the fine grid, a tile store's, no representatives are asked for."""
    return X.Config(grid=grid, classes=classes, n_reps=0 if grid == "fine" else CONFIG.n_reps)


def index_e(spark, d, grid: str = "tiles", label: str = "click"):
    return X.index_of(spark, d, config_of(grid), "e", label)


# ---- layouts on pseudo-labels and weights ----------------------------------------------------------------------------


@query(S.with_(*S.PSEUDO, SEARCH, select="SELECT video, gop, cost, row_mask, col_mask FROM best", recursive=True))
def layout_pseudo(spark, d):
    """The cheapest layout of each GOP on pseudo-labels with uniform weights; ties as in enumeration."""
    return index_e(spark, d).layouts.select(*GOP, "cost", "row_mask", "col_mask")


@query(S.with_(*S.PSEUDO, SEARCH, S.tiles(), select="SELECT * FROM ptiles", recursive=True))
def index_tiles(spark, d):
    return index_e(spark, d).tiles.select(*GOP, "i", "j", "x", "y", "w", "h")


#: A log of queries by label, from the events' types: what each asked of the representatives.
LOG = ("click", "click", "view", "error")
_ROOTS = f"""roots AS MATERIALIZED (SELECT e.video, e.gop, n.label, e.e, e.video * 1000000000 + e.gop * 10000 + e.ri * 100 + e.rj AS id
  FROM numbered n JOIN embedded e USING (video, gop, ri, rj) WHERE n.plabel = n.ri * 1000 + n.rj),
asked(label) AS (VALUES {", ".join(f"('{x}', {k})" for k, x in enumerate(LOG))}),
said AS (SELECT q.k, r.rep, CAST(count(s.video) AS DOUBLE) AS s FROM (SELECT column0 AS label, column1 AS k FROM (VALUES {", ".join(f"('{x}', {k})" for k, x in enumerate(LOG))}) v(column0, column1)) q
  CROSS JOIN (SELECT p.rep, t.video, t.gop, t.frame, t.i, t.j FROM px_reps p JOIN tf t ON t.id = p.rep_of) r
  JOIN ptiles b ON b.video = r.video AND b.gop = r.gop AND b.i = r.i AND b.j = r.j
  LEFT JOIN scene s ON s.video = r.video AND s.frame = r.frame AND s.label = q.label AND b.x <= s.x AND s.x + s.w <= b.x + b.w AND b.y <= s.y AND s.y + s.h <= b.y + b.h
  GROUP BY ALL),
accumulated AS MATERIALIZED (SELECT rep, sum(CASE WHEN t > 0 THEN s / t ELSE 0 END) AS v FROM (SELECT *, sum(s) OVER (PARTITION BY k) AS t FROM said) GROUP BY rep),
rooted AS (SELECT v.id, p.rep, round(list_distance(v.e, p.f), 6) AS dist, row_number() OVER (PARTITION BY v.id ORDER BY round(list_distance(v.e, p.f), 6), p.rep) AS k FROM roots v, px_reps p),
rclosest AS (SELECT id, rep, dist, sum(dist) OVER (PARTITION BY id) AS beta, count(*) OVER (PARTITION BY id) AS n FROM rooted WHERE k <= {CONFIG.closest}),
hat AS (SELECT id, round(CAST(round(1000000 * sum(v * CASE WHEN beta > 0 AND n > 1 THEN (beta - dist) / (beta * (n - 1)) ELSE 1.0 / n END)) AS BIGINT) / 1000000.0::DOUBLE, 6) AS h
  FROM rclosest JOIN accumulated USING (rep) GROUP BY id),
wweights AS MATERIALIZED (SELECT video, gop, label, greatest(1, CAST(round(1000000 * exp(h) / sum(exp(h)) OVER (PARTITION BY video, gop)) AS BIGINT)) AS weight FROM roots JOIN hat USING (id))"""
_ROOTS = _ROOTS.replace("asked(label) AS (VALUES " + ", ".join(f"('{x}', {k})" for k, x in enumerate(LOG)) + "),\n", "")


def log_scores(index, labels=LOG) -> list[dict[int, float]]:
    """Scores of the representatives by each query of a log: objects of its label that the detector finds in their tiles."""
    t = index.tiles.select(*GOP, "i", "j", *[F.col(c).alias(f"t{c}") for c in "xywh"])
    reps = X.rep_tiles(index).select("rep", *TILE)
    reps = t.where(F.col("video").isin(sorted({r["video"] for r in reps.select("video").collect()}))).join(F.broadcast(reps), [*GOP, "i", "j"])
    inside = F.expr("tx <= x and x + w <= tx + tw and ty <= y and y + h <= ty + th")
    found = index.scene.join(F.broadcast(reps), [*GOP, "frame"]).where(inside).groupBy("rep", "label").agg(F.count(F.lit(1)).alias("n")).collect()
    all_ = [r["rep"] for r in index.reps.select("rep").collect()]
    n = {(r["rep"], r["label"]): float(r["n"]) for r in found}
    return [{r: n.get((r, label), 0.0) for r in all_} for label in labels]


def workload(index, labels=LOG):
    """Weights of the pseudo-labels of each GOP (video, gop, label, weight) after a log of queries."""
    import numpy as np

    roots = index.plabels.where("plabel = ri * 1000 + rj").join(index.sequences.select(*GOP, "ri", "rj", "e"), [*GOP, "ri", "rj"])
    roots = roots.select(F.expr("video * 1000000000 + gop * 10000 + ri * 100 + rj").alias("id"), *GOP, "label", "e")
    reps = [(r["id"], np.array(r["e"])) for r in index.reps.orderBy("rep").collect()]
    return X.history_weights(index.plabels, roots, reps, index.config.closest, X.accumulated(log_scores(index, labels)))


@query(on_index("SELECT * FROM wweights", _ROOTS))
def index_weights(spark, d):
    return workload(index_e(spark, d)).withColumn("label", F.col("label").cast("long"))


_WSEARCH = S.search(cells="pcells", pre="w_", cost=f"list_sum([CASE WHEN (labels >> CAST(u.label AS INT)) & 1 = 1 THEN u.weight ELSE 0 END FOR u IN ws]) * ({CONFIG.k} * area + {CONFIG.b})")
_WSEARCH = _WSEARCH.replace("FROM w_merged GROUP BY ALL", "FROM w_merged JOIN listed USING (video, gop) GROUP BY ALL")


@query(on_index("SELECT video, gop, cost FROM w_best", _ROOTS, "listed AS MATERIALIZED (SELECT video, gop, list({'label': label, 'weight': weight}) AS ws FROM wweights GROUP BY ALL)", _WSEARCH))
def layout_workload(spark, d):
    """The cheapest layouts with weights from the log of queries."""
    index = index_e(spark, d)
    found = layout.search(layout.packed(index.pcells, index.bands, workload(index)), "dp", CONFIG.k, CONFIG.b)
    return found.select(*GOP, "cost")


@query()
def workload_sweep(spark, d):
    """Cost of reading all tiles with an object of either label, in layouts for mixes of queries for them (in tenths of
    "click", -1: unknown workload). Known workloads read the label that they ask for more cheaply."""
    index, mixes = index_e(spark, d), (0, 2, 5, 8, 10)
    weights = mixed_weights(index, spark.read.parquet(f"{d}/embeddings.parquet"), mixes)
    asked = [scenes.EVENT_LABELS.index(x) for x in ("click", "view")]

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            problem, own = gops.problems(batch)
            rows = []
            for mix in (-1, *mixes):
                _, row_mask, col_mask, _ = layout.solved(problem, own["label"], None, tile, "dp", weights=None if mix < 0 else batch.column("weights"), name=f"w{mix}")
                area, labels = problem.tiles(row_mask, col_mask, own["labels"])
                rows.append((mix, *[int((tile(1, area) * (labels >> k & 1)).sum()) for k in asked], *[int(np.any(labels >> k & 1)) for k in asked]))
            columns = [pa.array(c, t) for c, t in zip(zip(*rows, strict=True), (pa.int32(), *[pa.int64()] * 4), strict=True)]
            yield pa.RecordBatch.from_arrays(columns, ["mix", "click", "view", "clicked", "viewed"])

    tile = lambda weight, area: weight * (K * area + B)
    parts = index.packed().drop("row_mask", "col_mask").join(weights, GOP).mapInArrow(run, "mix int, click long, view long, clicked long, viewed long")
    # Without any tile of a label there is no sum.
    return parts.groupBy("mix").agg(*[F.when(F.max(has) > 0, F.sum(x)).alias(x) for x, has in (("click", "clicked"), ("view", "viewed"))])


def mixed_weights(index, embeddings, mixes):
    """`workload` for several mixes of "click" (in tenths) and "view" at once: video, gop, weights (a list of label and w<mix>)."""
    import numpy as np

    n = embeddings.count()
    roots = index.roots().withColumn("look", F.pmod("object_id", F.lit(n)))
    # Cells of one look have one vector.
    looks = semantic.appearance(roots.select("labels", "look").distinct().withColumn("object_id", F.col("look")), embeddings, index.config.classes)
    reps = [(r["id"], np.array(r["e"])) for r in index.reps.orderBy("rep").collect()]
    of = dict(zip(("click", "view"), log_scores(index, ("click", "view")), strict=True))
    past = {f"w{m}": X.accumulated([of["click"]] * m + [of["view"]] * (10 - m)) for m in mixes}
    hat = X.propagated(X.closest(looks.select("labels", "look", "e"), reps, index.config.closest), {}, **past)
    powers = [F.exp(F.round(F.col(c) / X.UNIT, 6)).alias(c) for c in past]
    rows = roots.join(hat, ["labels", "look"]).select(*GOP, "label", *powers)
    lists = rows.groupBy(*GOP).agg(F.array_sort(F.collect_list(F.struct("label", *past))).alias("l"))
    total = lambda c: F.aggregate("l", F.lit(0.0), lambda s, x: s + x[c]).alias(f"_{c}")
    share = lambda x, c: F.greatest(F.round(X.UNIT * x[c] / F.col(f"_{c}")).cast("long"), F.lit(1).cast("long")).alias(c)
    return lists.select("*", *map(total, past)).select(*GOP, F.transform("l", lambda x: F.struct(x["label"].alias("label"), *[share(x, c) for c in past])).alias("weights"))


@query(S.with_(S.SCENE_E, S.ISLANDS, select="SELECT least(sum(CAST(axis = 'x' AS INT)), sum(CAST(axis = 'y' AS INT))) > 3 AS greedy, count(DISTINCT (video, gop)) AS gops FROM islands GROUP BY video, gop", ).replace("SELECT least(sum", "SELECT greedy, CAST(sum(gops) AS BIGINT) AS gops FROM (SELECT least(sum").replace("GROUP BY video, gop", "GROUP BY video, gop) GROUP BY greedy"))
def strategy_choice(spark, d):
    """GOPs that go to either searcher if both axes may have no more than three bands for the dynamic programme."""
    index = index_e(spark, d)
    # Which searcher a GOP goes to follows from its bands; it need not be run for that.
    bands = index.bands.groupBy(*GOP).agg(*[F.sum(F.expr(f"cast(axis = '{a}' as int)")).alias(a) for a in "xy"])
    found = bands.select(F.when(F.least("x", "y") <= 3, "dp").otherwise("greedy").alias("searcher"))
    return found.groupBy((F.col("searcher") == "greedy").alias("greedy")).agg(F.count(F.lit(1)).alias("gops"))


# ---- proxies -----------------------------------------------------------------------------------------------------------


@query(on_index("SELECT video, gop, frame, i, j, hits, clicks, proxy FROM px"))
def tile_proxies(spark, d):
    return X.proxies(index_e(spark, d)).select(*TILE, "hits", "clicks", "proxy")


@query(on_index("SELECT video, CAST(sum(CAST(proxy > 0 AS INT)) AS BIGINT) AS kept, CAST(sum(CAST(proxy <= 0 AS INT)) AS BIGINT) AS pruned, CAST(sum(CASE WHEN proxy <= 0 THEN clicks ELSE 0 END) AS BIGINT) AS missed FROM px GROUP BY ALL"))
def tile_prune(spark, d):
    """Tiles that the default score keeps or prunes, and objects in pruned ones."""
    p = X.proxies(index_e(spark, d))
    return p.groupBy("video").agg(F.sum(F.expr("cast(proxy > 0 as int)")).alias("kept"), F.sum(F.expr("cast(proxy <= 0 as int)")).alias("pruned"), F.sum(F.expr("if(proxy <= 0, clicks, 0)")).alias("missed"))


@query(on_index("SELECT round(corr(proxy, clicks), 6) AS correlation, count(*) AS n FROM px"))
def tile_proxy_quality(spark, d):
    return X.proxies(index_e(spark, d)).agg(F.round(F.corr("proxy", "clicks"), 6).alias("correlation"), F.count(F.lit(1)).alias("n"))


# ---- aggregation: uniform frames, control variate by the proxy, stop at the error bound --------------------------------------

EPS, LEAST = 0.01, 100
ORDER = "(frame * 7919 + video * 104729) % 100003"
#: Shared by both engines: sums over the frames so far are whole numbers, so only these expressions are in doubles.
SLOPE = "CASE WHEN n * spp - sp * sp > 0 THEN CAST(n * syp - sy * sp AS DOUBLE) / CAST(n * spp - sp * sp AS DOUBLE) ELSE CAST(0 AS DOUBLE) END"
MEAN = "CAST(sy AS DOUBLE) / n - c * (CAST(sp AS DOUBLE) / n - CAST(p_all AS DOUBLE) / n_all)"
HALF = "1.96 * sqrt(greatest(CAST(0 AS DOUBLE), (CAST(n * syy - sy * sy AS DOUBLE) - c * CAST(n * syp - sy * sp AS DOUBLE)) / n / greatest(n - 1, 1) / n * (1 - CAST(n AS DOUBLE) / n_all)))"


#: Of a frame's tiles that are not pruned: what decoding and detection cost in all, and how many they are.
FRAME_COSTS = ", ".join(
    f"CAST(coalesce(sum(CASE WHEN proxy > 0 THEN {x} END), 0) AS BIGINT) AS {n}"
    for x, n in (("90 * pixels + 95000 + frame % 30 * (2 * pixels + 500)", "access"), ("greatest(least(100 * pixels + 20000, 380000), 30000)", "detect"), ("1", "kept"))
)


def stop_sql(source: str, out: str, proxy: str = "proxy // 1000") -> str:
    run = "OVER (PARTITION BY video ORDER BY o, frame ROWS UNBOUNDED PRECEDING)"
    sums = ", ".join(f"CAST(sum({x}) {run} AS BIGINT) AS {n}" for x, n in (("y", "sy"), ("y * y", "syy"), ("p", "sp"), ("p * p", "spp"), ("y * p", "syp")))
    return f"""{out}_frames AS MATERIALIZED (SELECT video, frame, CAST(sum(clicks) AS BIGINT) AS y, CAST(sum({proxy}) AS BIGINT) AS p,
    {FRAME_COSTS} FROM {source} GROUP BY ALL),
{out}_runs AS (SELECT *, {SLOPE} AS c FROM (SELECT video, frame, access, detect, kept, count(*) {run} AS n, {sums},
    count(*) OVER (PARTITION BY video) AS n_all, CAST(sum(p) OVER (PARTITION BY video) AS BIGINT) AS p_all
  FROM (SELECT *, {ORDER} AS o FROM {out}_frames))),
{out}_stops AS MATERIALIZED (SELECT *, round({MEAN}, 6) AS mean, round({HALF}, 6) AS half FROM {out}_runs),
{out} AS MATERIALIZED (SELECT video, min(n) AS n FROM {out}_stops WHERE n >= least({LEAST}, n_all) AND half <= {EPS} GROUP BY video),
{out}_answer AS (SELECT video, n, mean, half FROM {out}_stops JOIN {out} USING (video, n)),
{out}_asked AS MATERIALIZED (SELECT s.video, s.frame, access, detect, kept FROM {out}_stops s JOIN {out} t ON s.video = t.video AND s.n <= t.n)"""


def running(tiles, *sums_of):
    """tiles (video, frame, clicks, p) -> one row per frame with the estimate after it in sampling order: n, mean, half, and
    further sums over its tiles."""
    frames = tiles.groupBy("video", "frame").agg(F.sum("clicks").cast("long").alias("y"), F.sum("p").cast("long").alias("p"), *sums_of)
    order = Window.partitionBy("video").orderBy(F.expr(ORDER), "frame").rowsBetween(Window.unboundedPreceding, 0)
    whole = Window.partitionBy("video")
    sums = {n: F.sum(F.expr(x)).over(order) for x, n in (("y", "sy"), ("y * y", "syy"), ("p", "sp"), ("p * p", "spp"), ("y * p", "syp"))}
    runs = frames.withColumns({"n": F.count(F.lit(1)).over(order), **sums, "n_all": F.count(F.lit(1)).over(whole), "p_all": F.sum("p").over(whole)})
    return runs.withColumn("c", F.expr(SLOPE)).withColumns({"mean": F.round(F.expr(MEAN), 6), "half": F.round(F.expr(HALF), 6)})


STOP = f"n >= least({LEAST}, n_all) and half <= {EPS}D"


def stopped(tiles, **sums):
    """The frames of each video up to the first at which the half width is within the bound: video, frame, n, last, mean, half,
    and further sums over a frame's tiles."""
    runs = running(tiles, *[F.coalesce(F.sum(x), F.lit(0)).cast("long").alias(n) for n, x in sums.items()])
    last = F.min(F.when(F.expr(STOP), F.col("n"))).over(Window.partitionBy("video"))
    return runs.withColumn("last", last).where("n <= last").select("video", "frame", "n", "last", "mean", "half", *sums)


@query(on_index("SELECT * FROM stop_answer", stop_sql("px", "stop")))
def aggregate_query(spark, d):
    """Mean clicks a frame of each video: frames in a fixed random order until 1.96 standard errors are within 0.01."""
    tiles = X.proxies(index_e(spark, d)).withColumn("p", F.expr("proxy div 1000"))
    return stopped(tiles).where("n = last").select("video", "n", "mean", "half")


@query(on_index("SELECT * FROM stop_answer", stop_sql("px", "stop", "0")))
def aggregate_query_uniform(spark, d):
    """The same without the control variate."""
    return stopped(X.proxies(index_e(spark, d)).withColumn("p", F.lit(0))).where("n = last").select("video", "n", "mean", "half")


@query(on_index("SELECT CAST(sum(CAST(abs(a.mean - t.mean) <= 0.01 AS INT)) AS BIGINT) AS within, count(*) AS videos FROM stop_answer a JOIN (SELECT video, avg(CAST(y AS DOUBLE)) AS mean FROM stop_frames GROUP BY ALL) t USING (video)", stop_sql("px", "stop")))
def aggregate_accuracy(spark, d):
    """Videos whose estimate is within the bound of the truth."""
    # One pass gives the estimate after each frame and, over all frames, the truth.
    runs = running(X.proxies(index_e(spark, d)).withColumn("p", F.expr("proxy div 1000")))
    stop = F.min(F.when(F.expr(STOP), F.struct("n", "mean")))["mean"]
    both = runs.groupBy("video").agg(stop.alias("mean"), F.avg("y").alias("t")).where("mean is not null")
    return both.agg(F.sum(F.expr("cast(abs(mean - t) <= 0.01 as int)")).alias("within"), F.count(F.lit(1)).alias("videos"))


# ---- limit: frames by the sum of their tiles' proxies, tiles by proxy ----------------------------------------------------------

WANTED, COUNT, BATCHES = 1000, 2, (1, 2, 4, 8, 16)
_QUEUE = f"""queued AS (SELECT *, sum(proxy) OVER (PARTITION BY video, frame) AS total, row_number() OVER (PARTITION BY video, frame ORDER BY proxy DESC, i, j) - 1 AS tile_rank FROM px),
ordered AS (SELECT *, sum(clicks) OVER (PARTITION BY video, frame ORDER BY tile_rank ROWS UNBOUNDED PRECEDING) - clicks AS found FROM queued),
looked AS (SELECT video, frame, total, sum(CASE WHEN found < {COUNT} THEN 1 ELSE 0 END) AS needed, count(*) AS all_, max(found + clicks) >= {COUNT} AS ok FROM ordered GROUP BY ALL),
upto AS (SELECT *, sum(CAST(ok AS INT)) OVER (ORDER BY total DESC, video, frame ROWS UNBOUNDED PRECEDING) AS oks FROM looked),
used AS (SELECT * FROM upto WHERE oks < {WANTED} OR (oks = {WANTED} AND ok))"""


def frame_queue(index):
    """limit.queue of the index's tiles."""

    def of(tile, start):
        import numpy as np
        import pyarrow as pa

        hits = pa.ListArray.from_arrays(pa.array(np.append(start, len(tile["video"])), pa.int32()), pa.array(tile["clicks"]))
        columns = [pa.array(tile[c][start]) for c in ("video", "frame")]
        return pa.RecordBatch.from_arrays([*columns, pa.array(np.add.reduceat(tile["proxy"], start)), hits], ["video", "frame", "total", "hits"])

    queue = X.by_frame(index, of, "video long, frame long, total long, hits array<long>")
    return limit.queue(X.proxies(index).select("video", "frame", "i", "j", "proxy", F.col("clicks").alias("hits"))) if queue is None else queue


def limit_pages(spark, d):
    queue = frame_queue(index_e(spark, d))
    queue = X.keep(queue, X.Index(spark, X.folder(spark), CONFIG), "queue")
    return limit.Pages(queue)


@query(on_index("SELECT CAST(sum(needed) AS BIGINT) AS decoded, CAST(sum(needed) AS BIGINT) AS inferred, CAST(sum(CAST(ok AS INT)) AS BIGINT) AS frames FROM used", _QUEUE))
def limit_serial(spark, d):
    r = limit.run_limit(limit_pages(spark, d), WANTED, COUNT, 1, "serial")
    return spark.sql(f"SELECT {r.decoded}L AS decoded, {r.inferred}L AS inferred, {len(r.frames)}L AS frames")


def _limit(order):
    def run(spark, d):
        pages, rows = limit_pages(spark, d), []
        for batch in BATCHES:
            r = limit.run_limit(pages, WANTED, COUNT, batch, order)
            rows.append(f"({batch}, {r.batches}L, {r.decoded}L, {r.inferred}L, {r.wasted}L, {len(r.frames)}L)")
        return spark.sql(f"SELECT * FROM VALUES {', '.join(rows)} AS t(batch, batches, decoded, inferred, wasted, frames)")

    run.__doc__ = f"Limit query in {order} order by batches of several sizes: batches, tiles decoded, inferred, decoded in vain."
    return run


QUERIES |= {"limit_row": _limit("row"), "limit_column": _limit("column"), "limit_strict_row": _limit("strict_row")}
ORACLES["limit_column"] = on_index(
    f"""SELECT CAST(b AS INT) AS batch, CAST(sum(chunks) AS BIGINT) AS batches, CAST(sum(least(all_, chunks * b)) AS BIGINT) AS decoded, CAST(sum(needed) AS BIGINT) AS inferred,
  CAST(sum(least(all_, chunks * b) - needed) AS BIGINT) AS wasted, CAST(sum(CAST(ok AS INT)) AS BIGINT) AS frames
FROM (SELECT *, (needed + b - 1) // b AS chunks FROM used, (VALUES {", ".join(f"({b})" for b in BATCHES)}) t(b)) GROUP BY b""",
    _QUEUE,
)


# ---- select with a recall target ------------------------------------------------------------------------------------------

BUDGET, RECALL = 10_000, 0.9
DRAW = f"CAST(floor({BUDGET} * chance + CAST({ORDER} AS DOUBLE) / 100003) AS BIGINT)"
CHANCE = "0.9 * w / greatest(w_all, 1) + CAST(0.1 AS DOUBLE) / n_all"
TARGET = f"least(CAST(1 AS DOUBLE), {RECALL} + 1.645 * sqrt(CAST({RECALL * (1 - RECALL)} AS DOUBLE) / positives))"
_SELECT = f"""sframes AS (SELECT video, frame, CAST(sum(clicks) AS BIGINT) AS y, CAST(sum(proxy) AS BIGINT) AS p FROM px GROUP BY ALL),
swide AS (SELECT *, CAST(sum(w) OVER () AS DOUBLE) AS w_all, count(*) OVER () AS n_all FROM (SELECT *, CAST(floor(sqrt(CAST(p AS DOUBLE))) AS BIGINT) AS w FROM sframes)),
drawn AS MATERIALIZED (SELECT *, {DRAW} AS m FROM (SELECT *, {CHANCE} AS chance FROM swide)),
hit AS (SELECT p, m, m / ({BUDGET} * chance) AS e FROM drawn WHERE m > 0 AND y > 0),
curve AS (SELECT p, round(sum(e) OVER (ORDER BY p DESC), 6) AS above, round(sum(e) OVER (), 6) AS total, CAST(sum(m) OVER () AS BIGINT) AS positives FROM hit),
tau AS (SELECT coalesce(max(p), 0) AS tau FROM curve WHERE above >= round({TARGET} * total, 6)),
chosen AS (SELECT video, frame, p >= tau AS by_score, y FROM drawn, tau WHERE p >= tau OR (m > 0 AND y > 0))"""


def selection(spark, d):
    """Frames (video, frame, y, p, m draws, tau): proxy-weighted draws for the detector, importance weights, and the
    largest threshold at which the estimated recall, with a margin, reaches the target.

    A frame is drawn floor(budget * chance + u) times with a hashed u, which has the right mean and keeps the draws to
    about the budget. What meets in one task is the drawn positives, no more than the budget.
    """
    index = index_e(spark, d)
    frames = X.proxies(index).groupBy("video", "frame").agg(F.sum("clicks").cast("long").alias("y"), F.sum("proxy").cast("long").alias("p"))
    frames = frames.withColumn("w", F.floor(F.sqrt(F.col("p").cast("double"))).cast("long"))
    sums = frames.agg(F.sum("w").cast("double").alias("w_all"), F.count(F.lit(1)).alias("n_all"))
    drawn = frames.crossJoin(F.broadcast(sums)).withColumn("chance", F.expr(CHANCE)).withColumn("m", F.expr(DRAW))
    hit = drawn.where("m > 0 and y > 0").select("p", "m", F.expr(f"m / ({BUDGET} * chance)").alias("e"))
    all_ = Window.partitionBy(F.lit(0))
    curve = hit.withColumns({"above": F.round(F.sum("e").over(all_.orderBy(F.desc("p"))), 6), "total": F.round(F.sum("e").over(all_), 6), "positives": F.sum("m").over(all_)})
    tau = curve.where(F.expr(f"above >= round({TARGET} * total, 6)")).agg(F.coalesce(F.max("p"), F.lit(0)).alias("tau"))
    return drawn.crossJoin(F.broadcast(tau))


@query(on_index("SELECT video, frame, by_score FROM chosen", _SELECT))
def select_recall_target(spark, d):
    """Frames with a click, to a recall of 0.9: those over the threshold, and drawn ones that the detector confirmed."""
    return selection(spark, d).where("p >= tau or m > 0 and y > 0").select("video", "frame", (F.col("p") >= F.col("tau")).alias("by_score"))


@query(on_index("SELECT (SELECT tau FROM tau) AS tau, CAST(sum(m) AS BIGINT) AS draws, round(CAST(sum(CASE WHEN (p >= (SELECT tau FROM tau) OR m > 0) AND y > 0 THEN 1 ELSE 0 END) AS DOUBLE) / sum(CAST(y > 0 AS INT)), 6) AS recall, round(CAST(sum(CASE WHEN (p >= (SELECT tau FROM tau) OR m > 0) AND y > 0 THEN 1 ELSE 0 END) AS DOUBLE) / sum(CASE WHEN p >= (SELECT tau FROM tau) OR (m > 0 AND y > 0) THEN 1 ELSE 0 END), 6) AS \"precision\" FROM drawn", _SELECT))
def select_accuracy(spark, d):
    """Threshold, detector calls, and the true recall and precision of the selection."""
    s = selection(spark, d)
    right = F.sum(F.expr("cast((p >= tau or m > 0) and y > 0 as int)")).cast("double")
    return s.agg(
        F.max("tau").alias("tau"), F.sum("m").alias("draws"), F.round(right / F.sum(F.expr("cast(y > 0 as int)")), 6).alias("recall"),
        F.round(right / F.sum(F.expr("cast(p >= tau or m > 0 and y > 0 as int)")), 6).alias("precision"),
    )


# ---- track: recursive intervals ---------------------------------------------------------------------------------------------


def _round_sql(s: int) -> str:
    return f"""ends{s} AS (SELECT v.t, d.*, CAST(d.frame > v.t AS INT) AS side FROM spans{s} v JOIN scene d ON d.video = v.video AND (d.frame = v.t OR d.frame = v.t + {s})),
met{s} AS (SELECT a.video, a.t, a.object_id AS a, b.object_id AS b FROM ends{s} a JOIN ends{s} b ON a.side = 0 AND b.side = 1 AND a.video = b.video AND a.t = b.t AND a.label = b.label
  AND abs(2 * a.x + a.w - 2 * b.x - b.w) <= {2 * s} AND abs(2 * a.y + a.h - 2 * b.y - b.h) <= 1),
bad{s} AS MATERIALIZED (SELECT DISTINCT e.video, e.t FROM ends{s} e
  LEFT JOIN (SELECT video, t, a, count(*) AS n FROM met{s} GROUP BY ALL) f ON e.side = 0 AND f.video = e.video AND f.t = e.t AND f.a = e.object_id
  LEFT JOIN (SELECT video, t, b, count(*) AS n FROM met{s} GROUP BY ALL) g ON e.side = 1 AND g.video = e.video AND g.t = e.t AND g.b = e.object_id
  WHERE coalesce(f.n, g.n, 0) <> 1)"""


STRIDES = (4, 2, 1)
_TRACK = ["busy AS (SELECT DISTINCT video, frame FROM scene)", f"spans{STRIDES[0]} AS (SELECT DISTINCT video, frame // {STRIDES[0]} * {STRIDES[0]} - o AS t FROM busy, (VALUES (0), ({STRIDES[0]})) v(o) WHERE frame % {STRIDES[0]} = 0)"]
for _s in STRIDES[:-1]:
    _TRACK += [_round_sql(_s), f"spans{_s // 2} AS (SELECT video, t + o AS t FROM bad{_s}, (VALUES (0), ({_s // 2})) v(o))"]
_TRACK.append(
    "looked AS (SELECT video, frame, min(r) AS round FROM (SELECT video, frame, 1 AS r FROM busy WHERE frame % "
    + str(STRIDES[0])
    + " = 0"
    + "".join(f" UNION ALL SELECT b.video, b.t + {s // 2}, {k + 2} FROM bad{s} b JOIN busy ON busy.video = b.video AND busy.frame = b.t + {s // 2}" for k, s in enumerate(STRIDES[:-1]))
    + ") GROUP BY ALL)"
)
_TRACK = ",\n".join(_TRACK)


def track_rounds(scene):
    """Frames that a track query looks at (video, frame, round): every fourth, then the middle of each interval whose
    ends do not match one to one, and so on.

    Objects of an interval's ends match if they have one label and their centres are no farther apart than an object
    moves in that time. An interval is settled if each object of either end has exactly one match.
    """
    return track.rounds(scene, STRIDES)


@query(S.with_(S.SCENE_E, _TRACK, select="SELECT video, frame, CAST(round AS INT) AS round FROM looked"))
def track_query(spark, d):
    return track_rounds(scenes.event_paths(spark, d)).withColumn("round", F.col("round").cast("int"))


def track_accesses(spark, d, looked=None):
    """The track query's accesses in no order: kept tiles of each frame looked at, with its round."""
    looked = track_rounds(scenes.event_paths(spark, d)) if looked is None else looked
    return X.proxies(index_e(spark, d)).where("proxy > 0").join(looked, ["video", "frame"])


def track_workflow(spark, d):
    """The track query's accesses in order, round by round: kept tiles of each frame looked at (video, gop, i, j, pos, rank)."""
    path = X.Index(spark, X.folder(spark), CONFIG)
    tiles = track_accesses(spark, d, X.keep(track_rounds(scenes.event_paths(spark, d)), path, "looked"))
    order = Window.partitionBy("video").orderBy("round", "frame", "i", "j")
    return X.keep(tiles.select(*GOP, "frame", "i", "j", "pos", "pixels", "round", (F.row_number().over(order) - 1).alias("rank")), path, "workflow")


_FLOW = "flow AS (SELECT p.*, CAST(p.frame % 30 AS INT) AS pos, l.round FROM px p JOIN looked l ON l.video = p.video AND l.frame = p.frame WHERE proxy > 0)"


def on_track(select: str) -> str:
    return on_index(select, _TRACK, _FLOW)


def cached(codec=0, tile=0, state=False, workers=4):
    def run(spark, d):
        out = cache.simulate_cache(track_workflow(spark, d), workers, codec, tile, state)
        return out.agg(*[F.sum(c).alias(c) for c in ("opens", "pictures", "hits", "resets")])

    run.__doc__ = f"The track workflow on {workers} workers with {codec} decoders, {tile} raw tiles kept, state caching {state}."
    return run


QUERIES |= {
    "cache_none": cached(), "cache_codec": cached(64), "cache_state": cached(64, 0, True), "cache_tile": cached(64, 4096, True),
    "cache_tile_one_worker": cached(64, 4096, True, 1), "cache_unbounded": cached(1 << 30, 1 << 30, True, 1),
}
ORACLES["cache_none"] = on_track("SELECT count(*) AS opens, CAST(sum(pos + 1) AS BIGINT) AS pictures, CAST(0 AS BIGINT) AS hits, CAST(0 AS BIGINT) AS resets FROM flow")
#: With room for everything each sequence is opened once; a picture is a hit if a later one was read before it.
ORACLES["cache_unbounded"] = on_track("""SELECT CAST(count(DISTINCT (video, gop, i, j)) AS BIGINT) AS opens, CAST(sum(greatest(pos - coalesce(high, -1), 0)) AS BIGINT) AS pictures,
  CAST(sum(CAST(pos <= coalesce(high, -1) AS INT)) AS BIGINT) AS hits, CAST(0 AS BIGINT) AS resets
FROM (SELECT *, max(pos) OVER (PARTITION BY video, gop, i, j ORDER BY round, frame ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS high FROM flow)""")


@query(on_track("SELECT count(*) AS opens, CAST(sum(last + 1) AS BIGINT) AS pictures FROM (SELECT max(pos) AS last FROM flow GROUP BY video, gop, i, j)"))
def replay_coalesced(spark, d):
    return cache.replay_coalesced(track_accesses(spark, d))


@query(on_track("SELECT pos, count(*) AS accesses FROM flow GROUP BY ALL"))
def track_positions(spark, d):
    """Accesses by position in the GOP of the track query's workflow."""
    return track_accesses(spark, d).groupBy("pos").agg(F.count(F.lit(1)).alias("accesses"))


# ---- runs of methods: model cost by stage ---------------------------------------------------------------------------------

K, B = CONFIG.k, CONFIG.b
_ACCESS = "(90 * {p} + 95000 + pos * (2 * {p} + 500))"
_DETECT = "greatest(least(100 * {p} + 20000, 380000), 30000)"
WORKERS = 8


def _charged_sql(method: str, source: str, stop: str, reps: bool) -> str:
    access, detect = _ACCESS.format(p="pixels"), _DETECT.format(p="pixels")
    out = f"""SELECT '{method}' AS method, 'decode' AS stage, CAST(sum(access) AS BIGINT) AS cost, CAST(sum(kept) AS BIGINT) AS tiles FROM {stop}_asked
UNION ALL SELECT '{method}', 'detect', CAST(sum(detect) AS BIGINT), CAST(sum(kept) AS BIGINT) FROM {stop}_asked"""
    if reps:
        out += f"""
UNION ALL SELECT '{method}', 'propagate', 3 * count(*), count(*) FROM {source}
UNION ALL SELECT '{method}', 'representatives', CAST(sum({access} + {detect}) AS BIGINT), count(*) FROM (SELECT x.*, CAST(x.frame % 30 AS INT) AS pos FROM {source} x JOIN {source}_reps r ON r.rep_of = x.id)"""
    return out


_STORE = f"""ftiles AS MATERIALIZED (SELECT video, gop, ri AS i, rj AS j, xlo AS x, ylo AS y, xhi - xlo AS w, yhi - ylo AS h FROM cells),
{S.seen("ftiles", "ff")},
fx AS MATERIALIZED (SELECT *, 1000 * greatest(0, 1000 * clicks + id * 7919 % 501 - 250) AS proxy FROM ff)"""
_WHOLE = ",\n".join(WHOLE[1:])
RUNS = (
    _STORE, _WHOLE, stop_sql("px", "tstop"), stop_sql("wx", "wstop"), stop_sql("fx", "fstop"),
    f"""runs AS MATERIALIZED ({_charged_sql("tile-index", "px", "tstop", True)}
UNION ALL {_charged_sql("frame-embedding", "wx", "wstop", True)}
UNION ALL {_charged_sql("tile-store", "fx", "fstop", False)}
UNION ALL SELECT 'tile-store', 'scan', CAST(sum(90 * p + 95000 + 29 * (2 * p + 500)) AS BIGINT), count(*) FROM (SELECT w * h AS p FROM ftiles)
UNION ALL SELECT 'tile-store', 'score', CAST(sum(30 * 20 * w * h) AS BIGINT), count(*) FROM ftiles
UNION ALL SELECT 'exact', 'decode', CAST(count(*) * ({K} * 3600 + {B}) AS BIGINT), count(*) FROM wf
UNION ALL SELECT 'exact', 'detect', CAST(count(*) * 380000 AS BIGINT), count(*) FROM wf),
parallel AS MATERIALIZED (SELECT * FROM runs UNION ALL SELECT 'tile-store-parallel', stage, CASE WHEN stage IN ('decode', 'scan') THEN cost // {WORKERS} ELSE cost END, tiles FROM runs WHERE method = 'tile-store')""",
)


def charged(method: str, tiles):
    """Cost by stage of the aggregation query over tiles (pos, pixels, proxy), of those not pruned in the frames that it asks
    for: (method, stage, cost, tiles). A frame's costs are summed up with its clicks, so tiles are read and moved once."""
    kept, stages = F.col("proxy") > 0, {"decode": cost.RUN.access(F.col("pos"), F.col("pixels")), "detect": cost.RUN_DETECTOR.of(F.col("pixels"))}
    each = {k: F.when(kept, v.cast("long")) for k, v in stages.items()}
    asked = stopped(tiles.withColumn("p", F.expr("proxy div 1000")), **each, kept=kept.cast("long"))
    # Without a tile there is no sum.
    sums = asked.agg(*[F.sum(F.when(F.col("kept") > 0, F.col(k))).alias(k) for k in stages], F.coalesce(F.sum("kept"), F.lit(0)).alias("tiles"))
    return sums.select(F.lit(method).alias("method"), F.explode(F.create_map(*[x for k in stages for x in (F.lit(k), F.col(k))])).alias("stage", "cost"), "tiles")


def charged_frames(method: str, index):
    """`charged` of an index's tiles, summed up by frame where their GOP is read; a video's frames are then put in order and
    stopped in one task, as the windows of `stopped` do it."""
    fine = index.config.grid == "fine"

    def of(tile, start):
        import numpy as np
        import pyarrow as pa

        clicks, pixels, pos = tile["clicks"], tile["pixels"], np.fmod(tile["frame"], scenes.G)
        if fine:
            ids = tile["video"] * 1_000_000_000 + tile["frame"] * 10_000 + tile["i"] * 100 + tile["j"]
            tile["proxy"] = 1000 * np.maximum(0, 1000 * clicks + np.fmod(ids * 7919, 501) - 250)
        proxy = tile["proxy"]
        parts, access, detect = cost.RUN, 0, cost.RUN_DETECTOR
        for x, times in ((parts.init, 1), (parts.seek, pos), (parts.decode, 1), (parts.release, 1)):
            access = access + times * (pixels * x.k + x.b)
        kept = proxy > 0
        each = (clicks, np.sign(proxy) * (np.abs(proxy) // 1000), kept * access, kept * np.clip(pixels * detect.k + detect.b, detect.low, detect.high), kept)
        sums = dict(zip(names, (tile["frame"][start], *(np.add.reduceat(x.astype(np.int64), start) for x in each)), strict=True))
        video, gop = tile["video"][start], tile["gop"][start]
        at = np.flatnonzero(np.concatenate(([True], (video[1:] != video[:-1]) | (gop[1:] != gop[:-1]))))
        return pa.RecordBatch.from_arrays([pa.array(video[at]), gops.as_records("frames", np.diff(np.append(at, len(video))), sums)], ["video", "frames"])

    names = gops.RECORDS["frames"].names
    frames = X.by_frame(index, of, "video long, frames binary", None if fine else "clicks")
    if frames is None:
        return charged(method, online_scores(index.seen) if fine else X.proxies(index))

    def stop(batches):
        import numpy as np
        import pyarrow as pa

        for table in gops.whole_runs(batches, ("video",), gops.ROWS // scenes.G):
            read = [gops.from_records("frames", x) for x in table.column("frames").chunks]
            flat, counts = (np.concatenate(x) for x in zip(*read, strict=True))
            video = np.repeat(table.column("video").to_numpy(), counts)
            order = np.lexsort((flat["frame"], np.fmod(flat["frame"] * 7919 + video * 104729, 100003), video))
            own = {c: flat[c][order] for c in names} | {"video": video[order]}
            start = gops.runs(own["video"])
            size = np.diff(np.append(start, len(order)))
            so_far = lambda x: (s := np.cumsum(x)) - np.repeat(s[start] - x[start], size)
            y, p, n = own["y"], own["p"], np.arange(len(order)) - np.repeat(start, size) + 1
            sy, syy, sp, spp, syp = map(so_far, (y, y * y, p, p * p, y * p))
            n_all = np.repeat(size, size)
            # SLOPE and HALF (and above ORDER), step by step in the same order; a half width that is rounded to six places is within the bound if it is below this.
            top, below = n * syp - sy * sp, n * spp - sp * sp
            c = np.where(below > 0, top.astype(float) / np.where(below > 0, below, 1).astype(float), 0.0)
            inner = ((n * syy - sy * sy).astype(float) - c * top.astype(float)) / n / np.maximum(n - 1, 1) / n * (1 - n.astype(float) / n_all)
            done = (n >= np.minimum(LEAST, n_all)) & (1.96 * np.sqrt(np.maximum(0.0, inner)) < EPS + 0.5e-6)
            last = np.minimum.reduceat(np.where(done, n, len(order) + 1), start)
            asked = (n <= np.repeat(np.where(last > len(order), 0, last), size)) & (own["kept"] > 0)
            sums = [[int(own[c][asked].sum())] for c in ("decode", "detect", "kept")]
            yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in sums], ["decode", "detect", "kept"])

    by_video = frames.repartition("video").sortWithinPartitions("video")
    got = by_video.mapInArrow(stop, "decode long, detect long, kept long").where("kept > 0")
    sums = got.agg(F.sum("decode").alias("decode"), F.sum("detect").alias("detect"), F.coalesce(F.sum("kept"), F.lit(0)).alias("tiles"))
    return sums.select(F.lit(method).alias("method"), F.explode(F.create_map(*[x for k in ("decode", "detect") for x in (F.lit(k), F.col(k))])).alias("stage", "cost"), "tiles")


def online_scores(seen):
    """The scoring network of a tile store: the true number of clicks with noise by the tile's id, never below 0."""
    return seen.withColumn("proxy", F.expr("1000 * greatest(0, 1000 * clicks + id * 7919 % 501 - 250)"))


def run_aggregate(spark, d, make=None, done=None):
    """Stage costs of the aggregation query by our index and by the baselines, each over the frames that it asks for itself.

    Of a tile index: propagation over all tiles, the representatives' own decoding and detection, and the tiles that are
    asked for and not pruned. Of a tile store: a scan and online scores of all tiles of the fine grid, then its own tiles.
    Its parallel form divides decoding among the workers. done(index) may be given for when an index is not needed any more:
    its costs are worked out before that.
    """
    make = make or (lambda grid: index_e(spark, d, grid))
    out, whole = None, scenes.WIDE * scenes.HIGH
    for method, grid in (("tile-index", "tiles"), ("frame-embedding", "untiled"), ("tile-store", "fine")):
        index = make(grid)
        parts = [charged_frames(method, index)]
        if grid != "fine":
            reps = X.rep_tiles(index)
            both = cost.RUN.access(F.col("pos"), F.col("pixels")) + cost.RUN_DETECTOR.of(F.col("pixels"))
            parts.append(index.n_seen().select(F.lit(method), F.lit("propagate"), F.col("n") * 3, "n"))
            parts.append(reps.agg(F.sum(both).cast("long").alias("c"), F.count(F.lit(1)).alias("n")).select(F.lit(method), F.lit("representatives"), "c", "n"))
        else:
            p = F.col("w") * F.col("h")
            scan = index.tiles.agg(F.sum(cost.RUN.access(F.lit(scenes.G - 1), p)).cast("long").alias("scan"), F.sum(p * 600).cast("long").alias("score"), F.count(F.lit(1)).alias("n"))
            parts.append(scan.select(F.lit(method), F.explode(F.create_map(F.lit("scan"), F.col("scan"), F.lit("score"), F.col("score"))), "n"))
        if grid == "untiled":
            each = {"decode": K * whole + B, "detect": 380_000}
            parts += [index.n_seen().select(F.lit("exact"), F.lit(s), F.col("n") * c, "n") for s, c in each.items()]
        own = parts[0]
        for x in parts[1:]:
            own = own.union(x)
        if done:
            own = X.keep(own, X.Index(spark, X.folder(spark), CONFIG), "runs")
            done(index)
        out = own if out is None else out.union(own)
    store = out.where("method = 'tile-store'").withColumn("cost", F.expr(f"if(stage in ('decode', 'scan'), cost div {WORKERS}, cost)"))
    return out.union(store.withColumn("method", F.lit("tile-store-parallel")))


def runs_of(spark, d):
    """run_aggregate, worked out once in an application."""
    key = (spark.sparkContext.applicationId, d)
    if key not in _RUNS:
        _RUNS[key] = X.keep(run_aggregate(spark, d), X.Index(spark, X.folder(spark), CONFIG), "runs")
    return _RUNS[key]


_RUNS: dict = {}


def on_runs(select: str) -> str:
    return on_index(select, *RUNS)


@query(on_runs("SELECT * FROM parallel"))
def stage_costs(spark, d):
    return runs_of(spark, d)


@query(on_runs("SELECT coalesce(method, 'all') AS method, coalesce(stage, 'all') AS stage, CAST(grouping(method, stage) AS INT) AS level, CAST(sum(cost) AS BIGINT) AS cost FROM parallel GROUP BY CUBE (method, stage)"))
def stage_rollup(spark, d):
    return cost.stage_rollup(runs_of(spark, d))


@query(on_runs("SELECT method, CAST(sum(cost) AS BIGINT) AS cost, round((SELECT sum(cost) FROM parallel WHERE method = 'frame-embedding') / sum(cost), 6) AS speedup FROM parallel GROUP BY method"))
def speedup(spark, d):
    return cost.speedup(runs_of(spark, d), "frame-embedding")


@query(on_runs("PIVOT (SELECT method, stage, cost FROM parallel) ON stage IN ('decode', 'detect', 'scan', 'score') USING CAST(sum(cost) AS BIGINT) GROUP BY method"))
def pivot_report(spark, d):
    return runs_of(spark, d).groupBy("method").pivot("stage", ["decode", "detect", "scan", "score"]).agg(F.sum("cost"))


def _of_label(label, scene="e"):
    def run(spark, d):
        # No other query asks for these indexes, so one is there at a time.
        def make(grid):
            index = X.index_of(spark, d, config_of(grid, 6 if scene == "l" else 5), scene, label)
            X.free_shuffles(spark)
            return index

        return run_aggregate(spark, d, make, X.dropped)

    run.__doc__ = f"Stage costs of the aggregation query for another class, {label}, of scene {scene.upper()}."
    return run


QUERIES |= {"stage_costs_view": _of_label("view"), "stage_costs_dense": _of_label("PROMO", "l")}


# ---- hierarchical layouts ---------------------------------------------------------------------------------------------------

_SUBCELLS = """placed AS (SELECT video, gop * 10000 + CAST(r.gr AS BIGINT) * 100 + c.gc AS gop, ri, rj, xlo, xhi, ylo, yhi FROM pcells
  JOIN row_groups r USING (video, gop, ri) JOIN col_groups c USING (video, gop, rj) JOIN best USING (video, gop, row_mask, col_mask)),
scells AS MATERIALIZED (SELECT video, gop, CAST(dense_rank() OVER (PARTITION BY video, gop ORDER BY ri) - 1 AS INT) AS ri, CAST(dense_rank() OVER (PARTITION BY video, gop ORDER BY rj) - 1 AS INT) AS rj,
  xlo, xhi, ylo, yhi, CAST(1 AS BIGINT) AS labels FROM placed),
sbands AS MATERIALIZED (SELECT DISTINCT video, gop, 'x' AS axis, rj AS r, xlo AS lo, xhi AS hi FROM scells UNION SELECT DISTINCT video, gop, 'y', ri, ylo, yhi FROM scells)"""


def _sub_sql(detect: str) -> str:
    search = S.search(cells="scells", islands="sbands", pre="s_", cost=detect)
    return S.with_(*S.PSEUDO, SEARCH, _SUBCELLS, search, select="SELECT video, gop // 10000 AS gop, CAST(gop // 100 % 100 AS INT) AS i, CAST(gop % 100 AS INT) AS j, cost, row_mask, col_mask FROM s_best", recursive=True)


def detector_of(model):
    def of(weight, area):
        import numpy as np

        return np.clip(model.k * area + model.b, model.low, model.high)

    return of


def sub_layouts(spark, d, model=cost.RUN_DETECTOR):
    """The sub-layout of each tile that costs a detector least: video, gop, i, j, cost, row_mask, col_mask."""
    tile = detector_of(model)

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            g, i, j, own = gops.problems(batch)[0].within(*(batch.column(c).to_numpy() for c in ("row_mask", "col_mask")))
            found = layout.solved(own, None, np.ones(len(own.cell_g), np.int64), tile)[:3]
            place = [batch.column(c).take(pa.array(g)) for c in GOP]
            yield pa.RecordBatch.from_arrays([*place, *map(pa.array, found), *(pa.array(x, pa.int32()) for x in (i, j))], [*GOP, "cost", "row_mask", "col_mask", "i", "j"])

    return index_e(spark, d).packed().mapInArrow(run, "video long, gop long, cost long, row_mask long, col_mask long, i int, j int")


@query(S.with_(*S.PSEUDO, SEARCH, _SUBCELLS, select="SELECT video, gop // 10000 AS gop, CAST(gop // 100 % 100 AS INT) AS i, CAST(gop % 100 AS INT) AS j, count(*) AS subtiles, CAST(sum((xhi - xlo) * (yhi - ylo)) AS BIGINT) AS pixels FROM scells GROUP BY ALL", recursive=True))
def sublayout_attach(spark, d):
    """Cells of the initial grid in each tile of the layout, and their pixels."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        for batch in batches:
            problem, _ = gops.problems(batch)
            g, i, j, own = problem.within(*(batch.column(c).to_numpy() for c in ("row_mask", "col_mask")))
            long = [np.diff(e)[:, 0][s[problem.cell_g] + r] for e, s, r in ((problem.rows, problem.row_start, problem.ri), (problem.cols, problem.col_start, problem.rj))]
            pixels = np.zeros(len(g), np.int64)
            np.add.at(pixels, own.cell_g, long[0] * long[1])
            place = [batch.column(c).take(pa.array(g)) for c in GOP]
            yield pa.RecordBatch.from_arrays([*place, *(pa.array(x, pa.int32()) for x in (i, j)), pa.array(np.bincount(own.cell_g, minlength=len(g))), pa.array(pixels)], [*GOP, "i", "j", "subtiles", "pixels"])

    return index_e(spark, d).packed().mapInArrow(run, "video long, gop long, i int, j int, subtiles long, pixels long")


@query(_sub_sql("greatest(least(100 * area + 20000, 380000), 30000)"))
def sublayout_search(spark, d):
    return sub_layouts(spark, d)


@query(_sub_sql("greatest(least(40 * area + 8000, 152000), 12000)"))
def detector_swap(spark, d):
    """Sub-layouts searched anew for another detector; the stored tiles stay."""
    return sub_layouts(spark, d, cost.RUN_SMALL_DETECTOR)


_JOINT = S.search(cells="pcells", pre="j_", cost=f"bit_count(labels) * ({K} * area + {B}) + greatest(least(100 * area + 20000, 380000), 30000)")


@query(S.with_(*S.PSEUDO, _JOINT, select="SELECT video, gop, cost, row_mask, col_mask FROM j_best", recursive=True))
def layout_joint(spark, d):
    """Layouts for one detector: retrieval and detection cost minimised together at ingestion."""
    index = index_e(spark, d)
    nn = detector_of(cost.RUN_DETECTOR)
    return layout.search(index.packed(), "dp", cost_of=lambda w, a: w * (K * a + B) + nn(w, a)).select(*GOP, "cost", "row_mask", "col_mask")


@query()
def sublayout_report(spark, d):
    """Detector cost of the track query's accesses: whole tiles, sub-tiles, the joint layout's tiles, each for the large
    and the small detector (sub-layouts are searched for each; the joint layout is made for the large one)."""
    index, path = index_e(spark, d), X.Index(spark, X.folder(spark), CONFIG)
    flow = X.keep(track_accesses(spark, d).select(*GOP, "frame", "i", "j", "pixels"), path, "flow")
    looked = flow.select(*GOP, "frame").distinct()
    in_joint = in_joint_tiles(spark, d, index).join(looked, [*GOP, "frame"], "left_semi")
    # A tile's sub-layout costs the same in each of its frames.
    asked = flow.groupBy(*GOP, "i", "j").agg(F.count(F.lit(1)).alias("n"))
    out = None
    for name, model in (("large", cost.RUN_DETECTOR), ("small", cost.RUN_SMALL_DETECTOR)):
        whole = flow.agg(F.sum(model.of(F.col("pixels"))).cast("long").alias("cost")).select(F.lit(name).alias("detector"), F.lit("tiles").alias("input"), "cost")
        subs = asked.join(sub_layouts(spark, d, model).select(*GOP, "i", "j", "cost"), [*GOP, "i", "j"]).agg(F.sum(F.col("cost") * F.col("n")).alias("cost")).select(F.lit(name), F.lit("sub-tiles"), "cost")
        both = in_joint.agg(F.sum(model.of(F.col("pixels"))).cast("long").alias("cost")).select(F.lit(name), F.lit("joint"), "cost")
        part = whole.union(subs).union(both)
        out = part if out is None else out.union(part)
    return out


def in_joint_tiles(spark, d, index):
    """Tiles of the joint layouts in frames that hold a region (video, gop, frame, pixels), in one pass over the scene."""
    nn, path = detector_of(cost.RUN_DETECTOR), X.Index(spark, X.folder(spark), CONFIG)
    looks = semantic.looks(spark.read.parquet(f"{d}/embeddings.parquet"), CONFIG.classes)
    if looks is None:
        tiles = layout.merged_tiles(index.pcells, index.bands, X.keep(layout_joint(spark, d), path, "joint")).select(*GOP, F.col("gr").alias("i"), F.col("gc").alias("j"), "x", "y", "w", "h")
        return X.tile_frames(index.scene, tiles)
    found = gops.index_gops(scenes.event_paths(spark, d), "click", looks, CONFIG.theta, "tiles", K, B, 64, cost_of=lambda w, a: w * (K * a + B) + nn(w, a))
    seen = found.select(*GOP, F.explode(F.transform("seen", lambda x: F.struct(x["frame"].alias("frame"), x["pixels"].alias("pixels")))).alias("_x")).select(*GOP, "_x.*")
    return X.keep(seen, path, "joint")


@query()
def index_profile(spark, d):
    """Latency of each stage of building the index, in milliseconds of wall time."""
    rows = ", ".join(f"({k}, '{n}', {1000 * s:.3f}D)" for k, (n, s) in enumerate(index_e(spark, d).profile))
    return spark.sql(f"SELECT * FROM VALUES {rows} AS t(step, stage, wall_ms)")


@query(on_index("SELECT video, count(*) AS tiles, CAST(sum(proxy) AS BIGINT) AS proxy FROM px WHERE frame BETWEEN 300 AND 600 GROUP BY ALL"))
def index_views_sql(spark, d):
    """A question in SQL over the index's views."""
    index = index_e(spark, d)
    index.views()
    X.proxies(index).createOrReplaceTempView("index_proxies")
    return spark.sql("SELECT video, count(*) AS tiles, sum(proxy) AS proxy FROM index_proxies WHERE frame BETWEEN 300 AND 600 GROUP BY video")
