"""DuckDB fragments that the oracles are put together from. Each is a list of CTEs without WITH."""

SCENE_E = r"""scene AS (
  SELECT user_id // 15 AS video, t AS frame, t // 30 AS gop, event_id AS object_id, event_type AS label,
    CAST(1 AS BIGINT) << (CASE event_type WHEN 'click' THEN 0 WHEN 'error' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 WHEN 'view' THEN 4 ELSE 5 END) AS bit,
    CAST(greatest(0, least(80 - w, (17 * user_id + 5 * event_id) % (80 - w) + (event_id % 3 - 1) * (t - t0))) AS INT) AS x,
    CAST((3 * (user_id % 15)) % (45 - h) AS INT) AS y, w, h
  FROM (SELECT *, CAST(3 + ce % 6 AS INT) AS w, CAST(2 + (ce // 6) % 4 AS INT) AS h, unnest(range(t0, t0 + d)) AS t FROM (
    SELECT event_id, user_id, event_type, CAST(round(value * 100) AS BIGINT) AS ce,
      (epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) // 360000000 AS t0,
      1 + CAST(regexp_extract(props, '"k": *(\d+)', 1) AS INT) % 12 AS d FROM events)))"""

SCENE_L = r"""scene AS (
  SELECT l_suppkey AS video, t AS frame, t // 30 AS gop, p_type AS label,
    CAST(1 AS BIGINT) << (CASE p_type WHEN 'ECONOMY' THEN 0 WHEN 'LARGE' THEN 1 WHEN 'MEDIUM' THEN 2 WHEN 'PROMO' THEN 3 WHEN 'SMALL' THEN 4 WHEN 'STANDARD' THEN 5 ELSE 6 END) AS bit,
    CAST((7 * l_partkey + l_orderkey) % (80 - w) AS INT) AS x,
    CAST((9 * ((CAST(l_quantity AS INT) - 1) // 10)) % (45 - h) AS INT) AS y, w, h
  FROM (SELECT *, CAST(2 + CAST(round(100 * l_discount) AS INT) % 6 AS INT) AS w,
      CAST(2 + CAST(round(100 * l_tax) AS INT) % 4 AS INT) AS h, unnest(range(t0, t0 + l_linenumber)) AS t
    FROM (SELECT *, CAST(date_diff('day', DATE '1995-01-01', CAST(l_shipdate AS DATE)) AS BIGINT) AS t0
      FROM lineitem JOIN part ON l_partkey = p_partkey)))"""

ISLANDS = """spans AS (
  SELECT DISTINCT video, gop, 'x' AS axis, x AS lo, x + w AS hi FROM scene
  UNION SELECT DISTINCT video, gop, 'y', y, y + h FROM scene),
reached AS (SELECT *, max(hi) OVER (PARTITION BY video, gop, axis ORDER BY lo, hi ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS reach FROM spans),
marked AS (SELECT *, sum(CASE WHEN reach IS NULL OR lo >= reach THEN 1 ELSE 0 END) OVER (PARTITION BY video, gop, axis ORDER BY lo, hi ROWS UNBOUNDED PRECEDING) - 1 AS r FROM reached),
islands AS (SELECT video, gop, axis, CAST(r AS INT) AS r, min(lo) AS lo, max(hi) AS hi FROM marked GROUP BY ALL)"""

BANDS = """edges AS (
  SELECT *, coalesce(lag(hi) OVER s, 0) AS before, lead(lo) OVER s AS next FROM islands WINDOW s AS (PARTITION BY video, gop, axis ORDER BY lo)),
strips AS (
  SELECT video, gop, axis, before AS lo, lo AS hi, false AS is_roi FROM edges WHERE before < lo
  UNION ALL SELECT video, gop, axis, lo, hi, true FROM edges
  UNION ALL SELECT video, gop, axis, hi, CASE axis WHEN 'x' THEN 80 ELSE 45 END, false FROM edges
    WHERE next IS NULL AND hi < CASE axis WHEN 'x' THEN 80 ELSE 45 END),
bands AS (SELECT video, gop, axis, CAST(row_number() OVER (PARTITION BY video, gop, axis ORDER BY lo) - 1 AS INT) AS k, lo, hi, is_roi FROM strips)"""

CELLS = """cells AS (
  SELECT s.video, s.gop, r.r AS ri, c.r AS rj, c.lo AS xlo, c.hi AS xhi, r.lo AS ylo, r.hi AS yhi, bit_or(s.bit) AS labels
  FROM (SELECT DISTINCT video, gop, x, y, w, h, bit FROM scene) s
  JOIN islands r ON r.axis = 'y' AND r.video = s.video AND r.gop = s.gop AND r.lo <= s.y AND s.y + s.h <= r.hi
  JOIN islands c ON c.axis = 'x' AND c.video = s.video AND c.gop = s.gop AND c.lo <= s.x AND s.x + s.w <= c.hi
  GROUP BY ALL),
labelled AS (SELECT video, gop, CAST(bit_count(bit_or(labels)) AS BIGINT) AS n FROM cells GROUP BY ALL)"""


def costs(k: int = 1, b: int = 1000) -> str:
    return f"""fixed AS (
  SELECT video, gop, CAST(bit_count(bit_or(labels)) AS BIGINT) AS n,
    CAST(sum(bit_count(labels) * ({k} * (xhi - xlo) * (yhi - ylo) + {b})) AS BIGINT) AS fine,
    CAST(bit_count(bit_or(labels)) * ({k} * (max(xhi) - min(xlo)) * (max(yhi) - min(ylo)) + {b}) AS BIGINT) AS coarse,
    CAST(bit_count(bit_or(labels)) * ({k} * 3600 + {b}) AS BIGINT) AS untiled
  FROM cells GROUP BY ALL)"""


def search(k: int = 1, b: int = 1000, cells: str = "cells", islands: str = "islands", cost: str | None = None, pre: str = "") -> str:
    """All spanning layouts by enumeration, and the best of each GOP. cost: of a tile, over its labels and area."""
    cost = cost or f"bit_count(labels) * ({k} * area + {b})"
    axis = lambda a, r, mask, g, lo, hi: f"""
  SELECT video, gop, r AS {r}, mask AS {mask}, g AS {g}, min(lo) OVER (PARTITION BY video, gop, mask, g) AS {lo}, max(hi) OVER (PARTITION BY video, gop, mask, g) AS {hi}
  FROM (SELECT *, bit_count(mask & ((CAST(1 AS BIGINT) << r) - 1)) AS g FROM (
    SELECT i.*, unnest(range(CAST(1 AS BIGINT) << (c - 1))) AS mask FROM {islands} i JOIN (
      SELECT video, gop, axis, CAST(count(*) AS INT) AS c FROM {islands} GROUP BY ALL) USING (video, gop, axis) WHERE axis = '{a}'))"""  # noqa: E731
    return f"""{pre}row_groups AS ({axis("y", "ri", "row_mask", "gr", "ylo_", "yhi_")}),
{pre}col_groups AS ({axis("x", "rj", "col_mask", "gc", "xlo_", "xhi_")}),
{pre}merged AS (
  SELECT video, gop, row_mask, col_mask, gr, gc, bit_or(labels) AS labels, any_value((yhi_ - ylo_) * (xhi_ - xlo_)) AS area
  FROM {cells} JOIN {pre}row_groups USING (video, gop, ri) JOIN {pre}col_groups USING (video, gop, rj) GROUP BY ALL),
{pre}spanning AS (
  SELECT video, gop, row_mask, col_mask, CAST(sum({cost}) AS BIGINT) AS cost, count(*) AS tiles FROM {pre}merged GROUP BY ALL),
{pre}best AS MATERIALIZED (
  SELECT video, gop, b.cost AS cost, b.row_mask AS row_mask, b.col_mask AS col_mask, b.tiles AS tiles FROM (
    SELECT video, gop, min({{'cost': cost, 'row_mask': row_mask, 'col_mask': col_mask, 'tiles': tiles}}) AS b FROM {pre}spanning GROUP BY ALL))"""


def with_(*parts: str, select: str, recursive: bool = False) -> str:
    return f"WITH {'RECURSIVE ' if recursive else ''}" + ",\n".join(parts) + "\n" + select


GRID_E = (SCENE_E, ISLANDS, CELLS)
GRID_L = (SCENE_L, ISLANDS, CELLS)


# ---- the index ------------------------------------------------------------------------------------------------------

#: Representative tile of each ROI cell: most ROI area in a frame, then the first frame.
REP = """rep AS (
  SELECT video, gop, ri, rj, labels, m.object_id AS object_id FROM (
    SELECT video, gop, ri, rj, labels, max({'area': area, 'f': -frame, 'object_id': object_id}) AS m FROM (
      SELECT s.video, s.gop, ri, rj, labels, frame, CAST(sum(w * h) AS BIGINT) AS area, max(object_id) AS object_id
      FROM scene s JOIN cells c ON c.video = s.video AND c.gop = s.gop AND xlo <= x AND x + w <= xhi AND ylo <= y AND y + h <= yhi
      GROUP BY ALL) GROUP BY ALL))"""


def embed(source: str, out: str, classes: int = 5) -> str:
    """`out`: the rows of `source`, which has labels (bits) and object_id, with their appearance e."""
    parts = " + ".join(f"CASE WHEN labels & {1 << k} > 0 THEN p{k}.proto[k] ELSE 0 END" for k in range(classes))
    joins = " ".join(f"JOIN protos p{k} ON p{k}.label = {k}" for k in range(classes))
    return f"""protos AS MATERIALIZED (SELECT label, arg_min(CAST(embedding AS DOUBLE[]), vec_id) AS proto FROM embeddings GROUP BY label),
{out}_sums AS (
  SELECT r.*, list_transform(range(1, 65), lambda k: 0.5 * CAST(z.embedding[k] AS DOUBLE) + {parts}) AS t
  FROM {source} r JOIN embeddings z ON z.vec_id % (SELECT count(*) FROM embeddings) = r.object_id % (SELECT count(*) FROM embeddings) {joins}),
{out} AS MATERIALIZED (SELECT * EXCLUDE (t), list_transform(t, lambda v: v / sqrt(list_dot_product(t, t))) AS e FROM {out}_sums)""".replace(
        "protos AS", f"{out}_protos AS"
    ).replace("JOIN protos", f"JOIN {out}_protos")


PLABELS = """near AS (
  SELECT a.video, a.gop, a.ri * 1000 + a.rj AS u, b.ri * 1000 + b.rj AS v FROM embedded a JOIN embedded b
  ON a.video = b.video AND a.gop = b.gop AND (a.ri, a.rj) < (b.ri, b.rj) AND list_dot_product(a.e, b.e) > 0.6),
edges AS (SELECT video, gop, u, v FROM near UNION ALL SELECT video, gop, v, u FROM near),
reach AS (SELECT video, gop, ri * 1000 + rj AS id, ri * 1000 + rj AS root FROM embedded
  UNION SELECT e.video, e.gop, e.v, r.root FROM reach r JOIN edges e ON e.video = r.video AND e.gop = r.gop AND e.u = r.id),
plabels AS MATERIALIZED (SELECT video, gop, CAST(id // 1000 AS INT) AS ri, CAST(id % 1000 AS INT) AS rj, CAST(min(root) AS INT) AS plabel FROM reach GROUP BY ALL),
numbered AS MATERIALIZED (SELECT video, gop, ri, rj, plabel, dense_rank() OVER (PARTITION BY video, gop ORDER BY plabel) - 1 AS label FROM plabels),
pcells AS MATERIALIZED (
  SELECT c.video, c.gop, c.ri, c.rj, xlo, xhi, ylo, yhi, CAST(1 AS BIGINT) << CAST(label AS INT) AS labels
  FROM cells c JOIN numbered USING (video, gop, ri, rj))"""

#: Up to the pseudo-labels of scene E, and the layout that they lead to with uniform weights, with its tiles.
PSEUDO = (*GRID_E, REP, embed("rep", "embedded"), PLABELS)


def tiles(best: str = "best", cells: str = "pcells", out: str = "ptiles", pre: str = "") -> str:
    return f"""{out} AS MATERIALIZED (SELECT video, gop, CAST(gr AS INT) AS i, CAST(gc AS INT) AS j, xlo_ AS x, ylo_ AS y, xhi_ - xlo_ AS w, yhi_ - ylo_ AS h
  FROM {cells} JOIN {pre}row_groups USING (video, gop, ri) JOIN {pre}col_groups USING (video, gop, rj) JOIN {best} USING (video, gop, row_mask, col_mask) GROUP BY ALL)"""


def seen(tiles_: str, out: str) -> str:
    """Tiles in frames that hold a region: what a detector would find there, and what the embedding is made from."""
    return f"""{out} AS MATERIALIZED (
  SELECT s.video, s.gop, s.frame, t.i, t.j, t.w * t.h AS pixels, count(*) AS hits, CAST(sum(CAST(label = 'click' AS INT)) AS BIGINT) AS clicks,
    bit_or(bit) AS labels, max(object_id) AS object_id,
    s.video * 1000000000 + s.frame * 10000 + t.i * 100 + t.j AS id
  FROM scene s JOIN {tiles_} t ON t.video = s.video AND t.gop = s.gop AND t.x <= s.x AND s.x + s.w <= t.x + t.w AND t.y <= s.y AND s.y + s.h <= t.y + t.h
  GROUP BY ALL)"""


def proxies(source: str, out: str, n_reps: int, closest: int = 3) -> str:
    """`out`: rows of the embedded `source` with `proxy`, the millionths of their propagated number of clicks."""
    parts = [f"{out}_r0 AS MATERIALIZED (SELECT id, e, clicks FROM {source} ORDER BY id LIMIT 1)"]
    for k in range(1, n_reps):
        far = ", ".join(f"round(list_distance(v.e, (SELECT e FROM {out}_r{q})), 9)" for q in range(k))
        parts.append(f"{out}_r{k} AS MATERIALIZED (SELECT id, e, clicks FROM (SELECT v.id, v.e, v.clicks, least({far}, 1e9) AS far FROM {source} v) ORDER BY far DESC, id LIMIT 1)")
    reps = " UNION ALL ".join(f"SELECT {k} AS rep, id AS rep_of, e AS f, clicks AS score FROM {out}_r{k}" for k in range(n_reps))
    return ",\n".join(parts) + f""",
{out}_reps AS MATERIALIZED ({reps}),
{out}_near AS (SELECT v.id, score, round(list_distance(v.e, f), 6) AS dist, row_number() OVER (PARTITION BY v.id ORDER BY round(list_distance(v.e, f), 6), rep) AS k FROM {source} v, {out}_reps),
{out}_closest AS (SELECT id, score, dist, sum(dist) OVER (PARTITION BY id) AS beta, count(*) OVER (PARTITION BY id) AS n FROM {out}_near WHERE k <= {closest}),
{out}_scores AS (SELECT id, CAST(round(1000000 * sum(score * CASE WHEN beta > 0 AND n > 1 THEN (beta - dist) / (beta * (n - 1)) ELSE 1.0 / n END)) AS BIGINT) AS proxy FROM {out}_closest GROUP BY id),
{out} AS MATERIALIZED (SELECT s.* EXCLUDE (e), proxy FROM {source} s JOIN {out}_scores USING (id))"""
