"""DuckDB SQL with the rows of the queries, written pair by pair: components by recursion, no grid and no windows."""

from __future__ import annotations

import math
from collections.abc import Callable, Iterable

from dirloc import queries as q
from dirloc.functions import angles, geo
from dirloc.operators.approaches import PUBLISHED
from dirloc.operators.cells import Cells
from dirloc.sources import fixtures as fx

_TRUTH = f"""k AS (SELECT p_partkey AS sign_id, p_partkey % 12 AS sign_type, p_partkey // 12 // 4 AS junction, (p_partkey // 12) % 4 AS leg FROM part),
k2 AS (SELECT *, junction % 5 AS kind, ((junction % 5) * 4 + leg + 1)::INT AS i FROM k),
truths AS (SELECT sign_id, sign_type, kind,
  ({fx.ORIGIN} + (junction % 20) * {fx.SPACING} + {list(fx.DX)}[i])::BIGINT AS x_mm,
  ({fx.ORIGIN} + (junction // 20) * {fx.SPACING} + {list(fx.DY)}[i])::BIGINT AS y_mm,
  (({list(fx.BASE)}[i] + {{turn}}) % 360)::BIGINT AS dir FROM k2)"""

_RAW = """li AS (SELECT l_orderkey o, l_linenumber::BIGINT l, l_partkey p, l_suppkey s, min(round(l_extendedprice * 100)::BIGINT) cents,
  min(round(l_discount * 100)::BIGINT) disc, min(l_quantity::BIGINT) qty, min(l_shipdate) ship FROM lineitem GROUP BY ALL),
li2 AS (SELECT *, ((o * 8 + l) * 100000 + p) * 10000 + s AS id FROM li),
raw AS (SELECT id, sign_type, sign_id AS planted_sign, (100 - 4 * disc)::BIGINT AS conf_pct, qty AS dist_m, date_trunc('month', ship) AS trip_start,
  (x_mm + {m} * ((o * 7919 + l * 104729 + s * 31) % 8001 - 4000))::BIGINT AS x_mm,
  (y_mm + {m} * ((o * 6101 + l * 15485 + s * 977) % 8001 - 4000))::BIGINT AS y_mm,
  ((dir + {r} * (cents % 31 - 15) + 360) % 360)::BIGINT AS dir FROM li2 JOIN truths ON p = sign_id)"""

_CLEAN = """det AS (SELECT * REPLACE ((CASE WHEN id % 163 = 1 THEN (sign_type + 1) % 12 ELSE sign_type END)::BIGINT AS sign_type)
  FROM raw WHERE conf_pct >= 80 AND dist_m <= 30 AND id % 45 <> 0)"""


def _base(layout: str = "calm") -> str:
    rough = layout == "rough"
    m, r = ("(CASE WHEN id % 13 = 0 THEN 3 ELSE 1 END)", "(CASE WHEN id % 17 = 0 THEN 3 ELSE 1 END)") if rough else ("1", "1")
    return ",\n".join([_TRUTH.format(turn="(junction * 37) % 90" if rough else "0"), _RAW.format(m=m, r=r), _CLEAN]).replace("det AS (", "det AS MATERIALIZED (").replace("truths AS (", "truths AS MATERIALIZED (")


_D2 = "((a.x_mm - b.x_mm)::DOUBLE * (a.x_mm - b.x_mm) + (a.y_mm - b.y_mm)::DOUBLE * (a.y_mm - b.y_mm))"
_CIRC = "(180 - abs(180 - abs(a.dir - b.dir) % 360))"
_LIN = "abs(a.dir - b.dir)"


def _near(eps_m: float) -> str:
    e = eps_m * 1000
    return f"abs(a.x_mm - b.x_mm) <= {e} AND abs(a.y_mm - b.y_mm) <= {e} AND {_D2} <= {e * e!r}"


def _dbscan(name: str, source: str, near: str, min_pts: int, keys: tuple[str, ...] = ("sign_type",)) -> str:
    """A table (the source's columns, cluster_id) by that name, from the definition."""
    same = " AND ".join(f"a.{k} = b.{k}" for k in keys)
    return f"""{name}_e AS MATERIALIZED (SELECT a.id AS a, b.id AS b FROM {source} a JOIN {source} b ON {same} AND {near}),
{name}_core AS MATERIALIZED (SELECT a AS id FROM {name}_e GROUP BY a HAVING count(*) >= {min_pts}),
{name}_ce AS MATERIALIZED (SELECT a, b FROM {name}_e WHERE a IN (SELECT id FROM {name}_core) AND b IN (SELECT id FROM {name}_core)),
{name}_reach AS (SELECT id AS v, id AS r FROM {name}_core UNION SELECT e.b, x.r FROM {name}_reach x JOIN {name}_ce e ON e.a = x.v),
{name}_lab AS MATERIALIZED (SELECT v AS id, min(r) AS cluster_id FROM {name}_reach GROUP BY v),
{name}_all AS (SELECT * FROM {name}_lab UNION ALL SELECT e.a, min(l.cluster_id) FROM {name}_e e JOIN {name}_lab l ON e.b = l.id WHERE e.a NOT IN (SELECT id FROM {name}_core) GROUP BY 1),
{name} AS MATERIALIZED (SELECT s.*, cluster_id FROM {source} s LEFT JOIN {name}_all USING (id))"""


def _chord(eps: float, scale: float) -> str:
    s, e = scale * 1000, eps * 1000
    return f"abs(a.x_mm - b.x_mm) <= {e} AND abs(a.y_mm - b.y_mm) <= {e} AND {_D2} + pow({s!r} * 2 * sin(radians({_CIRC}) / 2), 2) <= {e * e!r}"


def _spots(p: dict) -> str:
    return _dbscan("spot", "det", _near(p["eps"]), p["min_pts"]) + ",\nspots AS MATERIALIZED (SELECT * EXCLUDE cluster_id, cluster_id AS spot FROM spot WHERE cluster_id IS NOT NULL)"


def _two(p: dict, gap: str) -> str:
    return _spots(p) + ",\n" + _dbscan("arc", "spots", f"{gap} <= {p['max_angle']}", p["min_pts"], ("spot",)) + ",\nc AS MATERIALIZED (SELECT d.*, arc.cluster_id FROM det d LEFT JOIN arc USING (id))"


def _angle_first(p: dict) -> str:
    """The first step is over a type's counted directions."""
    return f"""bin AS MATERIALIZED (SELECT sign_type, dir, count(*) AS w, min(id) AS low FROM det GROUP BY ALL),
be AS MATERIALIZED (SELECT a.sign_type, a.dir AS d, b.dir AS e, b.w FROM bin a JOIN bin b ON a.sign_type = b.sign_type AND {_CIRC} <= {p['max_angle']}),
bc AS MATERIALIZED (SELECT sign_type, d FROM be GROUP BY ALL HAVING sum(w) >= {p['min_pts']}),
br AS (SELECT sign_type, d, d AS r FROM bc UNION SELECT br.sign_type, be.e, br.r FROM br JOIN be ON br.sign_type = be.sign_type AND br.d = be.d SEMI JOIN bc ON bc.sign_type = be.sign_type AND bc.d = be.e),
arc AS MATERIALIZED (SELECT br.sign_type, br.d AS dir, min(low) AS arc FROM br JOIN bin ON bin.sign_type = br.sign_type AND bin.dir = br.r GROUP BY ALL),
arcs AS MATERIALIZED (SELECT * FROM det JOIN arc USING (sign_type, dir)),
""" + _dbscan("spot", "arcs", _near(p["eps"]), p["min_pts"], ("sign_type", "arc")) + ",\nc AS MATERIALIZED (SELECT d.*, spot.cluster_id FROM det d LEFT JOIN spot USING (id))"


def _fuzzy(p: dict) -> str:
    """Memberships and centres of each spot, round by round, over its counted directions."""
    c, m, pi = p["c"], p["m"], math.pi
    turn = lambda x: f"({x} - {2 * pi!r} * floor({x} / {2 * pi!r}))"
    wrap = lambda x: f"({turn(f'({x} + {pi!r})')} - {pi!r})"
    start = ", ".join(repr((j + 0.5) * 2 * pi / c) for j in range(c))
    new = ", ".join(turn(wrap(f"(any_value(mu[{j}]) + CASE WHEN sum(um[{j}]) > 0 THEN sum(um[{j}] * dl[{j}]) / sum(um[{j}]) ELSE 0 END)")) for j in range(1, c + 1))
    objective = " + ".join(f"sum(um[{j}] * dl[{j}] * dl[{j}])" for j in range(1, c + 1))
    shares = lambda source: f"""(SELECT *, list_transform(inv, lambda x: x / list_sum(inv)) AS u FROM (SELECT *, CASE WHEN list_min(list_transform(dl, lambda x: abs(x))) < 1e-12
    THEN list_transform(dl, lambda x: CASE WHEN abs(x) < 1e-12 THEN 1.0::DOUBLE ELSE 0.0::DOUBLE END) ELSE list_transform(dl, lambda x: 1 / pow(abs(x), {2 / (m - 1)!r})) END AS inv
    FROM (SELECT *, list_transform(mu, lambda x: {wrap('(theta - x)')}) AS dl FROM {source})))"""  # noqa: E731
    return _spots(p) + f""",
bins AS MATERIALIZED (SELECT spot, dir, radians(dir::DOUBLE) AS theta, count(*)::DOUBLE AS w, min(id) AS low FROM spots GROUP BY ALL),
f AS (SELECT spot, 0 AS i, [{start}]::DOUBLE[] AS mu, NULL::DOUBLE[] AS used, NULL::DOUBLE AS last, false AS done FROM (SELECT DISTINCT spot FROM bins)
UNION ALL SELECT spot, i + 1, next, mu, objective, coalesce(abs(last - objective) < {p['min_impr']}, false) FROM
  (SELECT spot, any_value(i) AS i, any_value(mu) AS mu, any_value(last) AS last, {objective} AS objective, [{new}] AS next FROM
  (SELECT *, list_transform(u, lambda x: pow(x, {m!r}::DOUBLE) * w) AS um FROM {shares('(SELECT f.*, bins.theta, bins.w FROM f JOIN bins USING (spot) WHERE NOT f.done AND f.i < ' + str(p['max_iter']) + ')')}) GROUP BY spot)),
g AS (SELECT spot, dir, low, list_position(u, list_max(u)) AS j FROM {shares('(SELECT bins.*, e.used AS mu FROM bins JOIN (SELECT spot, arg_max(used, i) AS used FROM f GROUP BY spot) e USING (spot))')}),
h AS (SELECT spot, dir, min(low) OVER (PARTITION BY spot, j) AS cluster_id FROM g),
c AS MATERIALIZED (SELECT d.*, h.cluster_id FROM det d LEFT JOIN spots s USING (id) LEFT JOIN h ON s.spot = h.spot AND d.dir = h.dir)"""


def _joint(scale: float | None = None, min_pts: int = 2, **p) -> str:
    p = PUBLISHED["joint_chord"] | p
    s = p["eps"] / (2 * math.sin(math.radians(p["max_angle"]) / 2)) if scale is None else scale
    return _dbscan("c", "det", _chord(p["eps"], s), min_pts)


def _cluster(name: str, **params) -> str:
    """Tables of which the last, `c`, has the detections with an approach's clusters."""
    p = PUBLISHED[name] | params
    if name == "place_only":
        return _dbscan("c", "det", _near(p["eps"]), p["min_pts"])
    if name == "joint_chord":
        return _joint(**params)
    return _fuzzy(p) if name == "place_then_fuzzy" else _two(p, _LIN if name == "place_then_linear" else _CIRC)


_CLUSTERS = {n: _cluster(n) for n in PUBLISHED}


def _predict(source: str = "c", keys: str = "", n: int = 36, direction: str = "sector") -> str:
    w = 360.0 / n
    bin_ = f"floor(((dir + {w / 2}::DOUBLE) % 360) / {w}::DOUBLE)::BIGINT" if direction == "sector" else "dir"
    best = {"sector": f"arg_max(sector, k * 1000 - sector) * {w}::DOUBLE", "mode": "arg_max(sector, k * 1000 - sector)::DOUBLE", "circmean": "(degrees(atan2(sum(ss), sum(cc))) + 360) % 360"}[direction]
    return f"""sec AS (SELECT {keys} cluster_id, sign_type, {bin_} AS sector, count(*) AS k, sum(x_mm) AS sx, sum(y_mm) AS sy, sum(sin(radians(dir))) AS ss, sum(cos(radians(dir))) AS cc FROM {source} WHERE cluster_id IS NOT NULL GROUP BY ALL),
pred AS MATERIALIZED (SELECT {keys} cluster_id, sign_type, sum(sx)::DOUBLE / sum(k) AS x_mm, sum(sy)::DOUBLE / sum(k) AS y_mm, {best} AS dir, sum(k)::BIGINT AS n_points FROM sec GROUP BY ALL)"""


def _match(keys: str = "", turn: str = "cluster_id", truths: str = "truths") -> str:
    """Matches by a loop over the candidates of each type in their order, with lists of what is taken."""
    own = f"{keys} a.cluster_id".replace("n_trips,", "a.n_trips,")
    same = " AND o.n_trips = w.n_trips" if keys else ""
    using = "(n_trips, cluster_id" if keys else "(cluster_id"
    free = "NOT list_contains(w.ps, o.cluster_id) AND NOT list_contains(w.ts, o.sign_id)"
    okeys = keys.replace("n_trips,", "o.n_trips,")
    return f"""cand AS MATERIALIZED (SELECT *, d_ang / 180 + d_loc_m / 15 AS score FROM (SELECT {own}, a.sign_type, a.n_points, b.sign_id, {_CIRC}::DOUBLE AS d_ang, sqrt({_D2}) / 1000 AS d_loc_m FROM pred a JOIN {truths} b ON a.sign_type = b.sign_type AND {_near(15)})),
ordered AS MATERIALIZED (SELECT *, row_number() OVER (PARTITION BY {keys} sign_type ORDER BY {turn}, score, cluster_id, sign_id) AS k FROM cand),
walk AS (SELECT DISTINCT {keys} sign_type, 0::BIGINT AS k, []::BIGINT[] AS ps, []::BIGINT[] AS ts FROM ordered
UNION ALL SELECT {okeys} o.sign_type, o.k, CASE WHEN {free} THEN list_append(w.ps, o.cluster_id) ELSE w.ps END, CASE WHEN {free} THEN list_append(w.ts, o.sign_id) ELSE w.ts END FROM walk w JOIN ordered o ON o.sign_type = w.sign_type AND o.k = w.k + 1{same}),
won AS (SELECT {keys} unnest(ps) AS cluster_id, unnest(ts) AS sign_id FROM (SELECT {keys} sign_type, arg_max(ps, k) AS ps, arg_max(ts, k) AS ts FROM walk GROUP BY ALL)),
m AS MATERIALIZED (SELECT {keys} cluster_id, pred.sign_type, x.sign_id, x.d_ang, x.d_loc_m, x.score FROM pred LEFT JOIN (SELECT cand.* FROM cand JOIN won USING {using}, sign_id)) x USING {using}))"""


def _measures(fn: str) -> str:
    """Of `m`: counts, accuracy and errors; `fn` counts missed truths."""
    p, r = "tp / nullif(tp + fp, 0)", "tp / nullif(tp + fn, 0)"
    return f"""tp, fp, fn, round({p}, 6) AS precision, round({r}, 6) AS recall, round(2 * ({p}) * ({r}) / nullif(({p}) + ({r}), 0), 6) AS f1, round(mae_ang, 6) AS mae_ang, round(rmse_ang, 6) AS rmse_ang, round(mae_loc_m, 6) AS mae_loc_m, round(rmse_loc_m, 6) AS rmse_loc_m
FROM (SELECT *, {fn}::BIGINT AS fn FROM (SELECT {{by}} count(sign_id) AS tp, count(*) - count(sign_id) AS fp, avg(d_ang) AS mae_ang, sqrt(avg(d_ang * d_ang)) AS rmse_ang, avg(d_loc_m) AS mae_loc_m, sqrt(avg(d_loc_m * d_loc_m)) AS rmse_loc_m FROM m GROUP BY ALL))"""


_ALL, _SEEN = "(SELECT count(*) FROM truths) - tp", "(SELECT count(DISTINCT sign_id) FROM cand) - tp"


def _score(chain: str, fn: str = _ALL, head: str = "") -> str:
    """A row of scores of an approach, as a subquery of its own names."""
    return f"SELECT * FROM (WITH RECURSIVE {chain},\n{_match()}\nSELECT {head} {_measures(fn).format(by='')})"


def _each(sql: Callable[[str], str], names: Iterable[str] = tuple(PUBLISHED)) -> str:
    return "\nUNION ALL\n".join(f"SELECT '{n}' AS approach, * FROM ({sql(n)})" for n in names)


def _scores(layout: str = "calm", fn: str = _ALL, **params) -> str:
    return _with(_base(layout), _each(lambda n: _score(_cluster(n, **params) + ",\n" + _predict(), fn)))


def _matches(select: str) -> str:
    """A query over the matches of each approach."""
    return _each(lambda n: f"SELECT * FROM (WITH RECURSIVE {_cluster(n)},\n{_predict()},\n{_match()}\n{select})")


_CIRCULAR = _CLUSTERS["place_then_circular"]
_MATCHED = "SELECT cluster_id, sign_type, sign_id, round(d_ang, 6) AS d_ang, round(d_loc_m, 6) AS d_loc_m, round(score, 6) AS score FROM m"

_REGIONS = """_both AS (SELECT id, sign_type, x_mm, y_mm FROM det UNION ALL SELECT -sign_id - 1, sign_type, x_mm, y_mm FROM truths),
""" + "{dbscan}" + """,
rows_ AS MATERIALIZED (SELECT sign_type, cluster_id AS component, CASE WHEN id < 0 THEN -id - 1 ELSE id END AS id, id < 0 AS is_truth FROM reg),
sizes AS (SELECT sign_type, component, count(*) FILTER (is_truth) AS n FROM rows_ GROUP BY ALL),
shares AS (SELECT *, (sum(n) OVER (PARTITION BY sign_type ORDER BY md5(component::VARCHAR || ':0'), component ROWS UNBOUNDED PRECEDING) - n / 2) / nullif(sum(n) OVER (PARTITION BY sign_type), 0) AS share FROM sizes),
splits AS MATERIALIZED (SELECT rows_.*, CASE WHEN coalesce(share, 0) < 0.6::DOUBLE THEN 'train' WHEN share < 0.6::DOUBLE + 0.2::DOUBLE THEN 'validation' ELSE 'test' END AS split FROM rows_ JOIN shares USING (sign_type, component))"""

def _trip_curve(name: str, rank: str = "trip_start") -> str:
    missed = "(SELECT count(*) FROM truths) - tp"
    return f"""SELECT * FROM (WITH RECURSIVE {_cluster(name)},
rk AS MATERIALIZED (SELECT *, dense_rank() OVER (PARTITION BY cluster_id ORDER BY {rank}) AS r FROM c WHERE cluster_id IS NOT NULL),
each_n AS (SELECT n AS n_trips, rk.* FROM rk, (SELECT unnest(range(1, (SELECT max(r) FROM rk) + 1)) AS n) WHERE r <= n),
enough AS MATERIALIZED (SELECT * FROM each_n SEMI JOIN (SELECT n_trips, cluster_id FROM each_n GROUP BY ALL HAVING count(*) >= 2) USING (n_trips, cluster_id)),
{_predict("enough", "n_trips,")},
{_match("n_trips,")}
SELECT n_trips, {_measures(missed).format(by="n_trips,")})"""


def _split_sql(select: str) -> str:
    return _with(_base() + ",\n" + _REGIONS.format(dbscan=_dbscan("reg", "_both", _near(50), 1)), select)


def _knee() -> str:
    return f"SELECT approach, min(n_trips) AS n_trips FROM (SELECT *, max(f1) OVER (PARTITION BY approach) AS best FROM ({_each(_trip_curve)})) WHERE f1 >= best - 0.01::DOUBLE GROUP BY approach"


def _agreement(name: str) -> str:
    pairs = "sum(n * (n - 1) / 2)::DOUBLE"
    return f"""SELECT * FROM (WITH RECURSIVE {_cluster(name)},
cells AS (SELECT cluster_id, planted_sign, count(*) AS n FROM c WHERE cluster_id IS NOT NULL GROUP BY ALL),
t AS (SELECT (SELECT sum(n) FROM cells)::BIGINT AS n, (SELECT {pairs} FROM cells) AS s, (SELECT {pairs} FROM (SELECT sum(n) AS n FROM cells GROUP BY cluster_id)) AS sa, (SELECT {pairs} FROM (SELECT sum(n) AS n FROM cells GROUP BY planted_sign)) AS sb),
u AS (SELECT *, n * (n - 1) / 2 AS total FROM t)
SELECT n, round((total + 2 * s - sa - sb) / total, 6) AS rand, round((s - sa * sb / total) / ((sa + sb) / 2 - sa * sb / total), 6) AS adjusted_rand FROM u)"""


def _scenario(kind: str) -> str:
    k = fx.KINDS.index(kind)
    base = _base().replace("truths AS MATERIALIZED (", "every AS MATERIALIZED (").replace("JOIN truths ON", "JOIN every ON") + f""",
truths AS MATERIALIZED (SELECT * FROM every WHERE kind = {k})"""
    base = base.replace("det AS MATERIALIZED (", "det0 AS MATERIALIZED (") + ",\ndet AS MATERIALIZED (SELECT * FROM det0 WHERE planted_sign IN (SELECT sign_id FROM truths))"
    return _with(base, _each(lambda n: f"""SELECT * FROM (WITH RECURSIVE {_cluster(n)},\n{_predict()},\n{_match()}
SELECT (SELECT count(DISTINCT cluster_id) FROM c) AS clusters, (SELECT count(cluster_id) FROM c) AS clustered, (SELECT count(*) FROM c) AS detections, tp AS found, fp AS extra, fn AS missed, mae_ang, mae_loc_m FROM (SELECT {_measures(_ALL).format(by='')}))"""))


def _costs(name: str) -> str:
    """Cells by the rule that no two points of one are out of reach of each other."""
    p = PUBLISHED[name]
    grid = Cells(("x_mm", "y_mm"), p["eps"] * 1000, ("dir", 1000 * angles.balance(p["eps"], p["max_angle"])) if name == "joint_chord" else None)
    ring = f", floor(dir / {360.0 / grid.turns!r})::BIGINT" if grid.turns > 1 else ""
    cell = lambda t: f"[floor({t}.x_mm / {grid.side!r})::BIGINT, floor({t}.y_mm / {grid.side!r})::BIGINT{ring.replace('dir', t + '.dir')}]"
    place = "x_mm, y_mm, dir" if name == "joint_chord" else "x_mm, y_mm"
    one = name in ("place_only", "joint_chord")
    t = "c" if one else "spot"
    return f"""SELECT * FROM (WITH RECURSIVE {_cluster(name)}
SELECT {1 if one else 2}::BIGINT AS passes, (SELECT count(*) FROM det)::BIGINT {"" if one else "+ (SELECT count(*) FROM spots)"} AS rows, (SELECT count(*) FROM (SELECT DISTINCT sign_type, {place} FROM det)) AS points,
(SELECT count(*) FROM (SELECT DISTINCT sign_type, {cell('det')} FROM det)) AS cells,
(SELECT count(*) FROM (SELECT DISTINCT a.sign_type, {cell('a')} AS p, {cell('b')} AS q FROM {t}_e e JOIN det a ON e.a = a.id JOIN det b ON e.b = b.id) WHERE p < q) AS links)"""


_FIX = f"""f0 AS (SELECT event_id AS image_id, user_id AS trip_id, ts, event_type, regexp_extract(props, '"k": *([0-9]+)', 1)::BIGINT AS k, row_number() OVER (PARTITION BY user_id ORDER BY ts) AS seq FROM events),
f AS (SELECT *, ({fx.ORIGIN} + CASE trip_id % 4 WHEN 1 THEN seq * 20000 WHEN 3 THEN -seq * 20000 ELSE (k - 50) * 40 END)::BIGINT AS x, ({fx.ORIGIN} + CASE trip_id % 4 WHEN 0 THEN seq * 20000 WHEN 2 THEN -seq * 20000 ELSE (k - 50) * 40 END)::BIGINT AS y, (40 + (k * 37) % 160)::BIGINT AS box FROM f0),
g AS (SELECT *, x - lag(x) OVER w AS dx, y - lag(y) OVER w AS dy, lead(x) OVER w - x AS ex, lead(y) OVER w - y AS ey FROM f WINDOW w AS (PARTITION BY trip_id ORDER BY ts)),
h AS (SELECT *, (degrees(CASE WHEN dx IS NULL THEN atan2(ex, ey) ELSE atan2(dx, dy) END) + 360) % 360 AS heading, 26.0::DOUBLE * 4000 / 36.0 * {q.OBJECT_M} / box AS dist FROM g)"""


def _with(parts: str, select: str) -> str:
    return f"WITH RECURSIVE {parts}\n{select}"


def _sweep(column: str, thresholds: list[int], op: str) -> str:
    return _with(_base(), f"SELECT t::BIGINT AS threshold, count(*) FILTER ({column} {op} t) AS n FROM raw, (SELECT unnest({thresholds}) AS t) GROUP BY t")


_DET = ", ".join(q.DETECTION)

ORACLES: dict[str, str] = {
    "fix_truths": _with(_base(), "SELECT * FROM truths"),
    "fix_truths_rough": _with(_base("rough"), "SELECT * FROM truths"),
    "fix_detections": _with(_base(), f"SELECT {_DET} FROM det"),
    "fix_detections_rough": _with(_base("rough"), f"SELECT {_DET} FROM det"),
    "funnel": _with(_base(), """SELECT unnest(['raw', 'confident', 'near', 'corrected', 'retyped']) AS stage, unnest([count(*), count(*) FILTER (conf_pct >= 80), count(*) FILTER (conf_pct >= 80 AND dist_m <= 30),
  count(*) FILTER (conf_pct >= 80 AND dist_m <= 30 AND id % 45 <> 0), count(*) FILTER (conf_pct >= 80 AND dist_m <= 30 AND id % 45 <> 0 AND id % 163 = 1)]) AS n FROM raw"""),
    "confidence_sweep": _sweep("conf_pct", q.CONFIDENCES, ">="),
    "distance_sweep": _sweep("dist_m", q.DISTANCES, "<="),
    "corrections_applied": _with(_base(), """SELECT (CASE WHEN id % 163 = 1 THEN (sign_type + 1) % 12 ELSE sign_type END)::BIGINT AS sign_type, count(*) AS n, min(id) AS first_id, max(id) AS last_id FROM raw WHERE id % 45 <> 0 GROUP BY 1"""),
    "headings": _with(_FIX, "SELECT image_id, trip_id, round(heading, 6) AS heading, round((heading + 180) % 360, 6) AS facing FROM h"),
    "lens_positions": _with(_FIX, "SELECT image_id, round(dist, 6) AS dist_m, dist <= 30 AS near, round(x + 1000 * dist * sin(radians(heading)))::BIGINT AS x_mm, round(y + 1000 * dist * cos(radians(heading)))::BIGINT AS y_mm FROM h"),
    "asof_fix": _with(_FIX, "SELECT a.image_id, a.trip_id, b.x AS fix_cam_x_mm, b.y AS fix_cam_y_mm FROM f a ASOF LEFT JOIN f b ON a.trip_id = b.trip_id AND a.ts > b.ts"),
    "pixel_error_curve": f"SELECT d AS dist_m, e AS error_px, round(d * e / ({q.PIXELS_PER_METRE}::DOUBLE / d - e), 6) AS off_m FROM (SELECT DISTINCT l_quantity::BIGINT AS d FROM lineitem), (SELECT unnest(range(1, 6)) AS e)",
    "circ_gap_pairs": _with(_base(), "SELECT id, a, b, (180 - abs(180 - abs(a - b) % 360))::BIGINT AS circ, abs(a - b)::BIGINT AS lin, floor(((a + 5) % 360) / 10)::BIGINT AS sector_a, ((a + 180) % 360)::BIGINT AS opposite_a FROM (SELECT id, det.dir AS a, truths.dir AS b FROM det JOIN truths ON planted_sign = sign_id)"),
    "chord_table": _with(_base(), "SELECT id, a, round(2 * sin(radians(a) / 2), 6) AS chord, round(11.0::DOUBLE / (2 * sin(radians(a) / 2)), 6) AS balance FROM (SELECT id, least(dir, 360 - dir) AS a FROM det) WHERE a > 0"),
    "unit_points": _with(_base(), "SELECT id, a, round(cos(radians(a)), 6) AS x, round(sin(radians(a)), 6) AS y, round(sqrt(pow(cos(radians(a)) - 1, 2) + pow(sin(radians(a)), 2)), 6) AS chord FROM (SELECT id, dir AS a FROM det)"),
    "projected": _with(_base(), f"""SELECT sign_id, round(lat, 6) AS lat, round(lon, 6) AS lon, x_mm, y_mm, round(2 * {geo.EARTH_M} * asin(sqrt(pow(sin(radians(lat - {q.LAT0}) / 2), 2) + cos(radians({q.LAT0})) * cos(radians(lat)) * pow(sin(radians(lon - {q.LON0}) / 2), 2))), 3) AS far_m
FROM (SELECT *, degrees(y_mm / 1000.0 / {geo.EARTH_M}) + {q.LAT0} AS lat, degrees(x_mm / 1000.0 / {geo.EARTH_M}) / cos(radians({q.LAT0})) + {q.LON0} AS lon FROM truths)"""),
    "centre_errors": _with(_base() + ",\n" + _CIRCULAR, "SELECT cluster_id, round(avg(x_mm), 6) AS x_mm, round(avg(y_mm), 6) AS y_mm, round(stddev_samp(x_mm) / sqrt(count(*)), 6) AS x_mm_stderr, round(stddev_samp(y_mm) / sqrt(count(*)), 6) AS y_mm_stderr FROM c WHERE cluster_id IS NOT NULL GROUP BY cluster_id"),
    "wind_rose_junction": _with(_base(), "SELECT kind, sector, count(id) AS n FROM (SELECT kind, unnest(range(0, 36)) AS sector FROM (SELECT DISTINCT kind FROM truths WHERE kind IN (0, 1))) LEFT JOIN (SELECT id, kind, floor(((d.dir + 5) % 360) / 10)::BIGINT AS sector FROM det d JOIN truths ON planted_sign = sign_id) USING (kind, sector) GROUP BY ALL"),
    "eps_pairs": _with(_base(), f"SELECT a.id AS a, b.id AS b, {_D2}::BIGINT AS d2 FROM det a JOIN det b ON a.sign_type = b.sign_type AND a.id < b.id AND {_near(3.9)}"),
    **{n: _with(_base() + ",\n" + c, "SELECT id, sign_type, cluster_id FROM c") for n, c in _CLUSTERS.items()},
    **{f"{n}_rough": _with(_base("rough") + ",\n" + _CLUSTERS[n], "SELECT id, sign_type, cluster_id FROM c") for n in ("place_then_linear", "place_then_circular", "joint_chord")},
    "place_only_minpts4": _with(_base() + ",\n" + _dbscan("c", "det", _near(3.9), 4), "SELECT id, sign_type, cluster_id FROM c"),
    "joint_chord_minpts4": _with(_base() + ",\n" + _joint(min_pts=4), "SELECT id, sign_type, cluster_id FROM c"),
    "joint_chord_unscaled": _with(_base() + ",\n" + _joint(1.0), "SELECT id, sign_type, cluster_id FROM c"),
    **{f"predict_{n}": _with(_base() + ",\n" + c + ",\n" + _predict(), "SELECT cluster_id, sign_type, round(x_mm, 6) AS x_mm, round(y_mm, 6) AS y_mm, dir, n_points FROM pred") for n, c in _CLUSTERS.items()},
    "truth_candidates": _with(_base() + ",\n" + _CIRCULAR + ",\n" + _predict(), f"""SELECT cluster_id, sign_type, sign_id, round(d_ang, 6) AS d_ang, round(d_loc_m, 6) AS d_loc_m, round(d_ang / 180 + d_loc_m / 15, 6) AS score
FROM (SELECT a.cluster_id, a.sign_type, b.sign_id, {_CIRC}::DOUBLE AS d_ang, sqrt({_D2}) / 1000 AS d_loc_m FROM pred a JOIN truths b ON a.sign_type = b.sign_type AND {_near(15)})"""),
    "angle_first": _with(_base() + ",\n" + _angle_first(PUBLISHED["place_then_circular"]), "SELECT id, sign_type, cluster_id FROM c"),
    "angle_first_rough": _with(_base("rough") + ",\n" + _angle_first(PUBLISHED["place_then_circular"]), "SELECT id, sign_type, cluster_id FROM c"),
    "fuzzy_c_sweep": _with(_base(), "\nUNION ALL\n".join(f"SELECT *, {c}::BIGINT AS c FROM ({_score(_cluster('place_then_fuzzy', c=c) + ',' + _predict())})" for c in (1, 2, 3, 4))),
    "sector_sweep": _with(_base(), "\nUNION ALL\n".join(f"SELECT *, {n}::BIGINT AS n_sectors FROM ({_score(_CIRCULAR + ',' + _predict(n=n))})" for n in q.SECTOR_NUMBERS)),
    "direction_estimators": _with(_base(), "\nUNION ALL\n".join(f"SELECT *, '{d}' AS direction FROM ({_score(_CIRCULAR + ',' + _predict(direction=d))})" for d in ("sector", "circmean", "mode"))),
    **{k: _with(_base() + ",\n" + _CIRCULAR + ",\n" + _predict() + ",\n" + _match(turn=t), _MATCHED) for k, t in (("match_circular", "cluster_id"), ("match_by_size", "-n_points, cluster_id"), ("match_best_first", "score"))},
    "scores_all": _scores(),
    "scores_all_rough": _scores("rough"),
    "scores_common_eps": _scores(eps=q.COMMON_EPS),
    "scores_detectable": _scores(fn=_SEEN),
    "scores_test": _with(_base() + ",\n" + _REGIONS.format(dbscan=_dbscan("reg", "_both", _near(50), 1)) + """,
test_det AS MATERIALIZED (SELECT * FROM det SEMI JOIN (SELECT id FROM splits WHERE split = 'test' AND NOT is_truth) USING (id)),
test_truths AS MATERIALIZED (SELECT * FROM truths SEMI JOIN (SELECT id AS sign_id FROM splits WHERE split = 'test' AND is_truth) USING (sign_id))""", _each(lambda n: _score("det AS MATERIALIZED (SELECT * FROM test_det),\ntruths AS MATERIALIZED (SELECT * FROM test_truths),\n" + _cluster(n) + ",\n" + _predict()))),
    "leaderboard": _with(_base(), "SELECT approach, f1, rank() OVER (ORDER BY f1 DESC) AS rank FROM (" + _each(lambda n: _score(_cluster(n) + ",\n" + _predict())) + ")"),
    "costs": _with(_base(), _each(_costs)),
    "scores_by_type": _with(_base() + ",\n" + _CIRCULAR + ",\n" + _predict() + ",\n" + _match(), "SELECT sign_type, " + _measures("(SELECT count(*) FROM truths t WHERE t0.sign_type IS NULL OR t.sign_type = t0.sign_type) - tp").format(by="sign_type,").replace("GROUP BY ALL))", "GROUP BY ROLLUP (sign_type)) t0)")),
    "angle_error_percentiles": _with(_base(), "SELECT approach, unnest(" + str(q.PERCENTS) + ")::BIGINT AS percent, round(unnest(q), 6) AS d_ang FROM (" + _matches(f"SELECT quantile_cont(d_ang, {[p / 100 for p in q.PERCENTS]}) AS q FROM m WHERE sign_id IS NOT NULL") + ")"),
    "angle_outliers": _with(_base(), _matches(f"SELECT count(*) AS matched, count(*) FILTER (d_ang > {q.OUTLIER_DEGREES}) AS outliers, round(avg((d_ang > {q.OUTLIER_DEGREES})::INT), 6) AS share, round(avg(d_ang), 6) AS mae_ang, round(quantile_cont(d_ang, 0.5), 6) AS median FROM m WHERE sign_id IS NOT NULL")),
    "split_report": _split_sql("SELECT sign_type, split, count(*) FILTER (is_truth) AS n_truth, count(*) FILTER (NOT is_truth) AS n_points FROM splits GROUP BY CUBE (sign_type, split)"),
    "split_table": _split_sql("SELECT sign_type, " + ", ".join(f"count(*) FILTER ({'' if t == 'truth' else 'NOT '}is_truth AND split = '{s}') AS {s}_{t}" for s in ("train", "validation", "test") for t in ("truth", "points")) + " FROM splits GROUP BY sign_type"),
    "split_violations": _split_sql("SELECT sign_type, component, count(DISTINCT split) AS n_splits, count(*) FILTER (is_truth) AS n_truth, count(*) FILTER (NOT is_truth) AS n_points FROM splits GROUP BY ALL HAVING n_splits > 1"),
    "split_violations_by_id": _split_sql("SELECT sign_type, component, count(DISTINCT id % 3) AS n_splits, count(*) FILTER (is_truth) AS n_truth, count(*) FILTER (NOT is_truth) AS n_points FROM splits GROUP BY ALL HAVING n_splits > 1"),
    "trip_curve": _with(_base(), _each(_trip_curve)),
    "trip_curve_cameras": _with(_base(), _each(lambda n: _trip_curve(n, "trip_start, id % 2"))),
    "trip_knee": _with(_base(), _knee()),
    **{f"scenario_{k}": _scenario(k) for k in fx.KINDS},
    "centres_at_junction": _with(_base(), "SELECT approach, planted_sign // 48 AS junction, cluster_id, p.sign_type, round(p.x_mm, 6) AS x_mm, round(p.y_mm, 6) AS y_mm, round(p.dir, 6) AS dir, n_points FROM (" + _each(lambda n: f"SELECT * FROM (WITH RECURSIVE {_cluster(n)},\n{_predict()}\nSELECT * FROM pred)") + ") p JOIN det ON det.id = cluster_id"),
    "agreement": _with(_base(), _each(_agreement)),
    "approaches_differ": _with(_base(), "SELECT unnest(['both', 'only_place_then_circular', 'only_joint_chord']) AS which, unnest([count(*) FILTER (a = b), count(a) FILTER (a IS DISTINCT FROM b), count(b) FILTER (a IS DISTINCT FROM b)]) AS n FROM (SELECT a.cluster_id AS a, b.cluster_id AS b FROM " + " JOIN ".join(f"(SELECT * FROM (WITH RECURSIVE {_cluster(n)} SELECT id, cluster_id FROM c)) {x}" for x, n in (("a", "place_then_circular"), ("b", "joint_chord"))) + " USING (id))"),
    "top_signs": _with(_base() + ",\n" + _CIRCULAR + ",\n" + _predict(), "SELECT cluster_id, sign_type, round(x_mm, 6) AS x_mm, round(y_mm, 6) AS y_mm, round(dir, 6) AS dir, n_points FROM pred ORDER BY n_points DESC, cluster_id LIMIT 10"),
    "images_during_trips": _with(_FIX, "SELECT trip_id, trip, count(*) AS n, count(DISTINCT f.event_type) AS kinds FROM (SELECT trip_id, trip::BIGINT AS trip, min(ts) AS a, max(ts) AS b FROM (SELECT trip_id, ts, sum(new) OVER (PARTITION BY trip_id ORDER BY ts) AS trip FROM (SELECT user_id AS trip_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY ALL) t JOIN (SELECT ts, event_type FROM f) f ON f.ts BETWEEN t.a AND t.b GROUP BY ALL"),
    "trip_summary": _with(_base() + ",\n" + _CLUSTERS["place_then_circular"] + """,
rk AS (SELECT *, dense_rank() OVER (PARTITION BY cluster_id ORDER BY trip_start) AS r FROM c WHERE cluster_id IS NOT NULL),
two AS (SELECT * FROM rk WHERE r <= 2),
""" + _predict("two"), "SELECT cluster_id, sign_type, trips, round(x_mm, 6) AS x_mm, round(y_mm, 6) AS y_mm, dir, n_points FROM pred JOIN (SELECT cluster_id, max(r) AS trips FROM rk GROUP BY 1) USING (cluster_id) WHERE n_points >= 2"),
    "embed_density": _with(
        "pts AS (SELECT vec_id AS id, label::BIGINT AS sign_type, embedding[1]::DOUBLE AS x, embedding[2]::DOUBLE AS y FROM embeddings),\n" + _dbscan("c", "pts", f"(a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= {0.025**2!r}", 2), "SELECT id, sign_type, cluster_id FROM c"
    ),
    "trip_sessions": "SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS trip FROM (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY user_id, trip",
    "events_per_type_window": "SELECT event_type, strftime(time_bucket(INTERVAL 1 DAY, ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events GROUP BY ALL",
    "events_per_type_sliding": "SELECT event_type, strftime(time_bucket(INTERVAL 6 HOUR, ts) - to_hours(6 * k), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n FROM events, (SELECT unnest(range(0, 4)) AS k) GROUP BY ALL",
    "trips_by_gap": "SELECT trip_id, max(trip)::BIGINT AS trips, count(*) AS fixes FROM (SELECT *, sum(new) OVER (PARTITION BY trip_id ORDER BY ts) AS trip FROM (SELECT user_id AS trip_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) <= INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events)) GROUP BY trip_id",
}
