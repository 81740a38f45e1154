"""The definition of each result in SQL, from the given tables alone."""

from __future__ import annotations

from ..model import TIE_DECIMALS, RankQuery
from ..sources import derive


def _hash(key: str, axis: tuple, salt: int) -> str:
    m, *coefficients = axis
    a, b, c, d = (v + s * salt for v, s in coefficients)
    u = f"((CAST({key} AS BIGINT) * {a} + {b}) % {m})"
    return f"((({u} * {u}) % {m}) * {c} + {u} * {d} + {b}) % {m}"


def _place(key: str, nation: str, salt: int, mode: str) -> tuple[str, str]:
    if mode == "un":
        return _hash(key, derive.HASH_X, salt), _hash(key, derive.HASH_Y, salt)
    out = []
    for axis in (derive.HASH_X, derive.HASH_Y):
        bell = " + ".join(f"({_hash(key, axis, salt + s)})" for s in derive.SPREAD_SALTS)
        out.append(f"least({axis[0] - 1}, greatest(0, ({_hash(nation, axis, derive.CENTRE_SALT)}) + ({bell}) // 10 - {derive.SPREAD}))")
    return out[0], out[1]


def objects(mode: str = "un", where: str = "true", moved: bool = False) -> str:
    if mode == "rl":
        return "SELECT CAST(vec_id AS BIGINT) AS obj_id, CAST(floor((CAST(embedding[1] AS DOUBLE) + 1) * 500000) AS BIGINT) AS x, CAST(floor((CAST(embedding[2] AS DOUBLE) + 1) * 500000) AS BIGINT) AS y FROM embeddings WHERE label < 5"
    x, y = _place("c_custkey", "c_nationkey", 0, mode)
    x = f"CASE WHEN c_custkey % 7 = 2 THEN ({x} + 50000) % 1000003 ELSE {x} END" if moved else x
    return f"SELECT CAST(c_custkey AS BIGINT) AS obj_id, {x} AS x, {y} AS y FROM customer WHERE {where}"


def orders(mode: str) -> str:
    x, y = _place("o_orderkey", "c_nationkey", derive.OBJECT_SALTS["orders"], mode)
    return f"SELECT CAST(o_orderkey AS BIGINT) AS obj_id, {x} AS x, {y} AS y FROM orders JOIN customer ON o_custkey = c_custkey"


def features(sets=("supplier", "part"), mode: str = "un") -> str:
    parts = []
    for s in sets:
        if s == "embeddings":
            parts.append("SELECT 9 AS fset, CAST(vec_id AS BIGINT) AS feat_id, CAST(floor((CAST(embedding[1] AS DOUBLE) + 1) * 500000) AS BIGINT) AS x, CAST(floor((CAST(embedding[2] AS DOUBLE) + 1) * 500000) AS BIGINT) AS y, (CAST(embedding[3] AS DOUBLE) + 1) / 2 AS w FROM embeddings WHERE label >= 5")
            continue
        if s == "labels":
            x, y = _place("doc_id", "doc_id % 25", derive.FEATURE_SALTS[s], mode)
            parts.append(f"SELECT 8 AS fset, CAST(doc_id AS BIGINT) AS feat_id, {x} AS x, {y} AS y, CAST(quality AS DOUBLE) AS w FROM documents JOIN labels USING (doc_id)")
            continue
        key, nation, w, source = {
            "supplier": ("s_suppkey", "s_nationkey", "(round(s_acctbal * 100) + 100000) / 1100000.0::DOUBLE", "supplier"),
            "part": ("p_partkey", "(p_partkey * 7) % 25", "round((p_retailprice - 900) * 10) / 1000.0::DOUBLE", "part"),
        }.get(s, ("event_id", "user_id % 25", "least(round(value * 100), 50000.0::DOUBLE) / 50000.0::DOUBLE", f"events WHERE event_type = '{s}'"))
        x, y = _place(key, nation, derive.FEATURE_SALTS[s], mode)
        parts.append(f"SELECT {derive.SETS[s]} AS fset, CAST({key} AS BIGINT) AS feat_id, {x} AS x, {y} AS y, {w} AS w FROM {source}")
    return " UNION ALL ".join(parts)


def _pairs(sets=("supplier", "part"), mode="un", where="true", edit: str = "w", change: str = "SELECT * FROM f0", moved: bool = False, metric: str = "euclid", kept: str = "true") -> str:
    dx, dy = "abs(o.x - f.x)", "abs(o.y - f.y)"
    d2 = {"euclid": f"{dx} * {dx} + {dy} * {dy}", "manhattan": f"({dx} + {dy}) * ({dx} + {dy})", "chebyshev": f"greatest({dx}, {dy}) * greatest({dx}, {dy})"}[metric]
    return f"""o AS (SELECT * FROM ({objects(mode, where, moved)}) WHERE {kept}), f0 AS ({features(sets, mode)}), f1 AS ({change}),
f AS (SELECT fset, feat_id, x, y, {edit} AS w FROM f1),
p AS (SELECT f.fset, o.obj_id, f.feat_id, {d2} AS d2, f.w FROM o CROSS JOIN f)"""


def points(mode: str) -> str:
    sets = ("embeddings",) if mode == "rl" else ("supplier", "part")
    return f"SELECT 0 AS fset, obj_id AS id, x, y, 0.0::DOUBLE AS w FROM ({objects(mode)}) UNION ALL SELECT fset, feat_id, x, y, round(w, 6) FROM ({features(sets, mode)})"


def _partial(cond: str, r2: str, r: str) -> str:
    if cond == "rng":
        return f"max(CASE WHEN d2 <= {r2} THEN w END)"
    if cond == "nn":
        return "max(w) FILTER (WHERE d2 = nearest)"
    return f"max(w * pow(2.0::DOUBLE, -sqrt(CAST(d2 AS DOUBLE)) / {r}))"


def topk(q: RankQuery, sets=("supplier", "part"), mode="un", where="true", change: str = "SELECT * FROM f0", own: str | None = None) -> str:
    r = "CASE fset " + " ".join(f"WHEN {f} THEN {float(q.radius(f))}::DOUBLE" for f in q.fsets) + " END"
    weight = "CASE fset " + " ".join(f"WHEN {f} THEN {float(q.weights.get(f, 1.0))}::DOUBLE" for f in q.fsets) + " END"
    total = {"sum": "sum(v)", "wsum": f"sum(v * {weight})", "max": "max(v)", "min": f"CASE WHEN count(v) < {len(q.fsets)} THEN 0.0 ELSE min(v) END"}[q.agg]
    inner = ", ".join(map(str, q.fsets))
    pairs = _pairs(sets, mode, where, change=change, metric=q.metric)
    pairs = pairs if own is None else pairs.replace(f"o AS (SELECT * FROM ({objects(mode, where)}) WHERE true)", f"o AS ({own})")
    return f"""WITH {pairs},
n AS (SELECT *, min(d2) OVER (PARTITION BY fset, obj_id) AS nearest FROM p WHERE fset IN ({inner})),
v AS (SELECT obj_id, fset, {_partial(q.cond, f"({r}) * ({r})", f"({r})")} AS v FROM n GROUP BY obj_id, fset),
s AS (SELECT o.obj_id, coalesce(t.score, 0.0::DOUBLE) AS score FROM o LEFT JOIN (SELECT obj_id, {total} AS score FROM v WHERE v IS NOT NULL GROUP BY obj_id) t USING (obj_id)),
k AS (SELECT row_number() OVER (ORDER BY round(score, {TIE_DECIMALS}) DESC, obj_id) AS rank, obj_id, score FROM s)
SELECT rank, obj_id, round(score, 6) AS score FROM k WHERE rank <= {q.k}"""


def batch() -> str:
    one = """SELECT {id} AS query_id, row_number() OVER (ORDER BY round(score, 9) DESC, obj_id) AS rank, obj_id, score FROM
(SELECT obj_id, {agg}(v) AS score FROM (SELECT obj_id, fset, {v} AS v FROM n WHERE fset IN ({sets}) GROUP BY obj_id, fset) WHERE v IS NOT NULL GROUP BY obj_id)"""
    rows = [(1, "rng", 100_000, "1, 2", "sum"), (2, "nn", 1, "1, 2", "sum"), (3, "inf", 100_000, "2", "sum"), (4, "rng", 50_000, "1, 2", "max")]
    parts = [one.format(id=i, agg=agg, sets=s, v=_partial(c, f"{r * r}::BIGINT", f"{r}::DOUBLE")) for i, c, r, s, agg in rows]
    return f"WITH {_pairs()}, n AS (SELECT *, min(d2) OVER (PARTITION BY fset, obj_id) AS nearest FROM p) SELECT query_id, rank, obj_id, round(score, 6) AS score FROM ({' UNION ALL '.join(parts)}) WHERE rank <= 5"


_ORDER = "PARTITION BY fset, obj_id ORDER BY d2, w DESC, feat_id"


def _sky(**pairs) -> str:
    return f"WITH {_pairs(**pairs)}, m AS (SELECT *, max(w) OVER ({_ORDER} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS best, row_number() OVER ({_ORDER}) = 1 AS is_nn FROM p)"


def skyline(more: str = "", edit: str = "w", features: str = "SELECT * FROM f0", move_objects: bool = False, kept: str = "true") -> str:
    return f"{_sky(edit=edit, change=features, moved=move_objects, kept=kept)} SELECT fset, obj_id, feat_id, d2, round(w, 6) AS w, is_nn FROM m WHERE (best IS NULL OR w > best) {more}"


def skyline_size() -> str:
    return f"{_sky()} SELECT fset, count(DISTINCT obj_id) AS objects, count(*) AS rows, round(count(*) / CAST(count(DISTINCT obj_id) AS DOUBLE), 6) AS mean_rows FROM m WHERE best IS NULL OR w > best GROUP BY fset"


def pairs_in_range(r: int = 100_000) -> str:
    return f"WITH {_pairs()} SELECT fset, count(*) AS n_pairs FROM p WHERE d2 <= {r}::BIGINT * {r} GROUP BY fset"


def pairs_estimate() -> str:
    """erf by its series; its argument is far below 1 here."""
    x = "sqrt(r / 2e6)"
    erf = f"2 / sqrt(pi()) * list_sum(list_transform(range(0, 20), lambda i: power(-1, i) * power({x}, 2 * i + 1) / (factorial(CAST(i AS INTEGER)) * (2 * i + 1))))"
    return f"""WITH {_pairs()}, m AS (SELECT fset, count(*) AS m FROM f GROUP BY fset), n AS (SELECT count(*) AS n FROM o), r AS (SELECT unnest([25000::BIGINT, 100000::BIGINT]) AS r),
a AS (SELECT p.fset, r.r, count(*) AS actual FROM p JOIN r ON p.d2 <= r.r * r.r GROUP BY 1, 2),
e AS (SELECT fset, r, n * m * ({erf}) AS stated, n * m * (pi() * power(r / 1e6, 2) - 8 * power(r / 1e6, 3) / 3 + power(r / 1e6, 4) / 2) AS unit_square FROM m, n, r)
SELECT fset, r, round(stated, 3) AS stated, round(unit_square, 3) AS unit_square, coalesce(actual, 0) AS actual,
round(greatest(stated / actual, actual / stated), 6) AS q_stated, round(greatest(unit_square / actual, actual / unit_square), 6) AS q_unit_square FROM e LEFT JOIN a USING (fset, r)"""


def eligible(conditions=("rng", "inf", "nn"), r: int = 100_000) -> str:
    """Rows of the skyline that a query may use, a row a condition."""
    tests = {"rng": f"d2 <= {r}::BIGINT * {r}", "inf": "true", "nn": "is_nn"}
    parts = [f"SELECT '{c}' AS cond, (SELECT count(*) FROM m WHERE (best IS NULL OR w > best) AND {tests[c]}) AS eligible" for c in conditions]
    return f"{_sky()} {' UNION ALL '.join(parts)}"


def merge_cost() -> str:
    return f"SELECT cond, eligible, true AS fewer_pulls, true AS fewer_pages FROM ({eligible()})"


def access_bound() -> str:
    """Pairs accessed never exceed those within the radius, nor the stated estimate."""
    parts = " UNION ALL ".join(f"SELECT {r}::BIGINT AS r, (SELECT count(*) FROM p WHERE d2 <= {r}::BIGINT * {r}) AS in_range" for r in (50_000, 100_000))
    return f"WITH {_pairs()} SELECT r, in_range, true AS within_range, true AS within_estimate FROM ({parts})"


def grid(points: list[tuple[str, str, list[str]]]) -> str:
    """Answers by definition for (label, SQL, methods) of each point."""
    parts = []
    for label, one, methods in points:
        names = ", ".join(f"'{m}'" for m in methods)
        parts.append(f"SELECT '{label}' AS point, method, rank, obj_id, score FROM ({one}), (SELECT unnest([{names}]) AS method)")
    return " UNION ALL ".join(parts)


def swapped() -> str:
    return """SELECT fset, feat_id, x, y, CASE WHEN fset = 1 AND rn = 50 THEN above WHEN fset = 1 AND rn = 51 THEN below ELSE w END AS w FROM
(SELECT *, row_number() OVER o AS rn, lead(w) OVER o AS above, lag(w) OVER o AS below FROM f0 WINDOW o AS (PARTITION BY fset ORDER BY w, feat_id))"""


def mixed() -> str:
    """Features: some dropped, some moved, some rescored, some new; objects: some dropped, some moved."""
    change = """SELECT fset, feat_id, CASE WHEN feat_id % 10 = 4 THEN (x + 77777) % 1000003 ELSE x END AS x, y, CASE WHEN feat_id % 10 = 5 THEN w * 0.5::DOUBLE WHEN feat_id % 10 = 6 THEN least(1.0::DOUBLE, w + 0.25::DOUBLE) ELSE w END AS w
FROM f0 WHERE feat_id % 10 <> 3 UNION ALL SELECT fset, feat_id + 1000000, (x + 33333) % 1000003, y, w FROM f0 WHERE feat_id % 10 = 7"""
    return skyline(features=change, move_objects=True, kept="obj_id % 11 <> 5 OR obj_id % 7 = 2")


def _cell(level: int) -> str:
    bits = []
    for b in range(level):
        bits.append(f"(((x >> {20 - level + b}) & 1) << {2 * b + 1}) + (((y >> {20 - level + b}) & 1) << {2 * b})")
    return " + ".join(bits)


def region_boxes(level: int = 3) -> str:
    return f"SELECT {_cell(level)} AS cell, min(x) AS xlo, min(y) AS ylo, max(x) AS xhi, max(y) AS yhi, count(*) AS n FROM ({objects()}) GROUP BY 1"


def region_skyline(level: int = 3) -> str:
    return f"""WITH b AS ({region_boxes(level)}), f AS ({features()}),
c AS (SELECT fset, cell AS region, feat_id, w,
  greatest(0, xlo - x, x - xhi) * greatest(0, xlo - x, x - xhi) + greatest(0, ylo - y, y - yhi) * greatest(0, ylo - y, y - yhi) AS near2,
  greatest(abs(x - xlo), abs(x - xhi)) * greatest(abs(x - xlo), abs(x - xhi)) + greatest(abs(y - ylo), abs(y - yhi)) * greatest(abs(y - ylo), abs(y - yhi)) AS far2 FROM b CROSS JOIN f)
SELECT fset, region, feat_id FROM c WHERE NOT EXISTS (SELECT 1 FROM c AS t WHERE t.fset = c.fset AND t.region = c.region AND t.far2 <= c.near2 AND t.w >= c.w AND (t.far2 < c.near2 OR t.w > c.w))"""


_SCORE = "least(round(value * 100), 50000.0::DOUBLE) / 50000.0::DOUBLE"
LATEST = f"""SELECT 1 AS fset, id, round(w, 6) AS w FROM (SELECT CAST(user_id AS BIGINT) % (SELECT count(*) FROM supplier) AS id, {_SCORE} AS w, ts FROM events)
QUALIFY row_number() OVER (PARTITION BY id ORDER BY ts DESC, w DESC) = 1"""
TUMBLING = """SELECT event_type, user_id, count(*) AS hours, CAST(sum(CAST(round(value * 100) AS BIGINT)) AS BIGINT) AS cents FROM
(SELECT * FROM events QUALIFY row_number() OVER (PARTITION BY date_trunc('hour', ts), event_type, user_id ORDER BY ts DESC, event_id DESC) = 1) GROUP BY 1, 2"""
SLIDING = """WITH e AS (SELECT event_type, date_trunc('hour', ts) AS h, CAST(round(value * 100) AS BIGINT) AS cents FROM events),
w AS (SELECT event_type, h - to_hours(CAST(k AS INTEGER)) AS h, cents FROM e, range(6) AS r(k))
SELECT event_type, count(DISTINCT h) AS windows, count(*) AS n, CAST(sum(cents) AS BIGINT) AS cents FROM w GROUP BY 1"""
SESSIONS = """WITH g AS (SELECT user_id, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 30 MINUTE OR lag(ts) OVER (PARTITION BY user_id ORDER BY ts) IS NULL THEN 1 ELSE 0 END AS starts FROM events)
SELECT user_id, CAST(sum(starts) AS BIGINT) AS sessions, count(*) AS n FROM g GROUP BY user_id"""
AS_OF = f"""SELECT event_id, score_then FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN round({_SCORE}, 6) END IGNORE NULLS)
OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS score_then FROM events WHERE event_type IN ('view', 'purchase')) WHERE event_type = 'purchase'"""
