"""DuckDB twins, put together from common table expressions."""

from __future__ import annotations

import re

from seriesmend.sources.panels import PRIORITIES, SEGMENTS, TYPES

P1 = """
p1w AS (SELECT date_trunc('{unit}', l_shipdate) AS t, count(*) AS m1, sum(l_quantity) AS m2, sum(l_extendedprice) AS m3, sum(l_extendedprice * (1 - l_discount)) AS m4,
  sum(l_extendedprice * l_tax) AS m5, count(DISTINCT l_partkey) AS m6, count(DISTINCT l_suppkey) AS m7, sum(l_discount) AS m8, sum(l_tax) AS m9,
  sum(CASE WHEN l_linestatus = 'F' THEN l_quantity ELSE 0 END) AS m10 FROM lineitem GROUP BY 1),
p1 AS (SELECT 'all' AS group_id, row_number() OVER (ORDER BY t) AS seq, t, m1, m2, m3, m4, m5, m6, m7, m8, m9, m10 FROM p1w)"""


def _list(names) -> str:
    return "[" + ", ".join(f"CAST({n} AS DOUBLE)" for n in names) + "]"


def _long(source: str, names, name: str = "l") -> str:
    """A wide relation as (group_id, seq, series_ix, value)."""
    return f"{name} AS (SELECT group_id, seq, unnest(range(1, {len(names) + 1})) AS series_ix, unnest({_list(names)}) AS value FROM {source})"


M10 = [f"m{i}" for i in range(1, 11)]
FINAL = "SELECT group_id, CAST(seq AS BIGINT) AS seq, CAST(series_ix AS INTEGER) AS series_ix, round(value, 4) + 0.0 AS value FROM l"
Z = "z AS (SELECT group_id, seq, series_ix, CASE WHEN s > 0 THEN (value - a) / s ELSE value * 0 END AS value FROM (SELECT *, avg(value) OVER w AS a, stddev_pop(value) OVER w AS s FROM l WINDOW w AS (PARTITION BY group_id, series_ix)))"
ONE = f"WITH {P1.format(unit='day')}, {_long('p1', M10)}"
WEEK = f"WITH {P1.format(unit='week')}, {_long('p1', M10)}"


def numbered(body: str, names, by: str = "") -> str:
    over = f"PARTITION BY {by} ORDER BY t" if by else "ORDER BY t"
    group = by or "'all'"
    return f"w AS ({body}), p AS (SELECT {group} AS group_id, row_number() OVER ({over}) AS seq, * {'EXCLUDE (' + by + ')' if by else ''} FROM w), {_long('p', names)}"


_types = ", ".join(f"avg(value) FILTER (WHERE event_type = '{x}') AS e{i}" for i, x in enumerate(TYPES))
_prio = ", ".join(f"nullif(count(*) FILTER (WHERE o_orderpriority = '{x}'), 0) AS n{i}, sum(o_totalprice) FILTER (WHERE o_orderpriority = '{x}') AS s{i}" for i, x in enumerate(PRIORITIES))
_segment = ", ".join(f"sum(o_totalprice) FILTER (WHERE c_mktsegment = '{x}') AS s{i}" for i, x in enumerate(SEGMENTS))
_wide = []
for _i in range(1, 8):
    _f = f"FILTER (WHERE l_linenumber = {_i})"
    _wide += [f"nullif(count(*) {_f}, 0)", *(f"{s}sum({e}) {_f}" for s, e in (("", "l_quantity"), ("", "l_extendedprice"), ("", "l_extendedprice * (1 - l_discount)"), ("", "l_extendedprice * l_tax"), ("-", "l_discount"), ("", "l_tax"), ("", "l_quantity * l_discount"))), f"nullif(count(DISTINCT l_suppkey) {_f}, 0)"]

PANELS = {
    "panel_lineitem_measures": f"{ONE} {FINAL}",
    "panel_lineitem_lagged": f"WITH {P1.format(unit='day')}, s AS (SELECT group_id, t, seq, "
    + ", ".join(f"{'-' if k % 2 else ''}CASE WHEN seq > {3 * k} THEN avg(m3) OVER (ORDER BY seq ROWS BETWEEN {3 * k} PRECEDING AND {k} PRECEDING) END AS k{k}" for k in range(5))
    + f" FROM p1), q AS (SELECT group_id, row_number() OVER (ORDER BY t) AS seq, k0, k1, k2, k3, k4 FROM s WHERE k4 IS NOT NULL), {_long('q', [f'k{k}' for k in range(5)])} {FINAL}",
    "panel_lineitem_wide": "WITH " + numbered("SELECT date_trunc('week', l_shipdate) AS t, " + ", ".join(f"{e} AS c{i}" for i, e in enumerate(_wide)) + " FROM lineitem GROUP BY 1", [f"c{i}" for i in range(63)]) + " " + FINAL,
    "panel_events_type_grid": "WITH " + numbered(f"SELECT h AS t, {_types} FROM (SELECT unnest(generate_series(date_trunc('hour', min(ts)), date_trunc('hour', max(ts)), INTERVAL 1 HOUR)) AS h FROM events) LEFT JOIN events ON date_trunc('hour', ts) = h GROUP BY 1", [f"e{i}" for i in range(5)]) + " " + FINAL,
    "panel_events_measures": "WITH " + numbered("SELECT date_trunc('hour', ts) AS t, count(*) AS m1, sum(value) AS m2, avg(value) AS m3, max(value) AS m4, count(DISTINCT user_id) AS m5, sum(CASE WHEN event_type IN ('view', 'click') THEN value ELSE 0 END) AS m6 FROM events GROUP BY 1", [f"m{i}" for i in range(1, 7)]) + " " + FINAL.replace("4)", "6)"),
    "panel_embedding_rows": "WITH p AS (SELECT 'all' AS group_id, row_number() OVER (ORDER BY vec_id) AS seq, embedding FROM embeddings), l AS (SELECT group_id, seq, generate_subscripts(embedding, 1) AS series_ix, CAST(unnest(embedding) AS DOUBLE) AS value FROM p) " + FINAL,
    "panel_orders_priority": "WITH " + numbered(f"SELECT date_trunc('day', o_orderdate) AS t, {_prio} FROM orders GROUP BY 1", [f"{k}{i}" for i in range(5) for k in "ns"]) + " " + FINAL,
    "panel_user_groups": "WITH " + numbered(f"SELECT CAST(u.user_id AS VARCHAR) AS g, d AS t, {_types} FROM (SELECT DISTINCT user_id FROM events) u CROSS JOIN (SELECT unnest(generate_series(date_trunc('day', min(ts)), date_trunc('day', max(ts)), INTERVAL 1 DAY)) AS d FROM events) LEFT JOIN events e ON e.user_id = u.user_id AND date_trunc('day', ts) = d GROUP BY 1, 2", [f"e{i}" for i in range(5)], "g") + " " + FINAL,
    "panel_supplier_nation": "WITH n AS (SELECT n_nationkey, r_name AS g, row_number() OVER (PARTITION BY r_name ORDER BY n_nationkey) AS k FROM nation JOIN region ON n_regionkey = r_regionkey), " + numbered("SELECT g, date_trunc('month', l_shipdate) AS t, " + ", ".join(f"sum(l_extendedprice) FILTER (WHERE k = {k}) AS k{k}" for k in range(1, 6)) + " FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN n ON s_nationkey = n_nationkey GROUP BY 1, 2", [f"k{k}" for k in range(1, 6)], "g") + " " + FINAL,
    "panel_customer_segment": "WITH " + numbered(f"SELECT date_trunc('month', o_orderdate) AS t, {_segment} FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1", [f"s{i}" for i in range(5)]) + " " + FINAL,
}

#: Gap scenarios over a long relation l: g(series_ix, block_id, start_seq, end_seq).
N = "n AS (SELECT max(seq) AS n, max(series_ix) AS m FROM l)"


def tip(first: int, count: int | None, percent: int) -> str:
    last = "m" if count is None else str(first + count - 1)
    return f"{N}, g AS (SELECT series_ix, 1 AS block_id, n - (n * {percent} // 100) + 1 AS start_seq, n AS end_seq FROM (SELECT n, unnest(range({first}, {last} + 1)) AS series_ix FROM n))"


def _lcg(*parts) -> str:
    h = "CAST(12345 AS BIGINT)"
    for p in parts:
        h = f"((({h}) + {p}) * 1103515245 + 12345) % 2147483648"
    return h


def mcar(count: int | None, percent: int, block: int, seed: int) -> str:
    last = "m" if count is None else str(count)
    return (
        f"{N}, b AS (SELECT n, m, greatest(1, n * {percent} // {100 * block}) AS k FROM n), "
        f"s AS (SELECT n, k, n // k AS stride, unnest(range(1, {last} + 1)) AS series_ix FROM b), "
        f"e AS (SELECT *, unnest(range(1, k + 1)) AS block_id FROM s), "
        f"f AS (SELECT *, (block_id - 1) * stride + ({_lcg(seed, 'CAST(series_ix AS BIGINT)', 'CAST(block_id AS BIGINT)')}) % greatest(1, stride - {block}) + 1 AS start_seq FROM e), "
        f"g AS (SELECT series_ix, block_id, start_seq, least(n, start_seq + {block} - 1) AS end_seq FROM f)"
    )


GAP_FINAL = "SELECT CAST(series_ix AS INTEGER) AS series_ix, CAST(block_id AS INTEGER) AS block_id, CAST(start_seq AS BIGINT) AS start_seq, CAST(end_seq AS BIGINT) AS end_seq FROM g"
HIDE = "h AS (SELECT l.group_id, l.seq, l.series_ix, l.value AS truth, CASE WHEN g.series_ix IS NULL THEN l.value END AS value FROM {src} l LEFT JOIN g ON g.series_ix = l.series_ix AND l.seq BETWEEN g.start_seq AND g.end_seq)"
NEAR = """nb AS (SELECT *, last_value(value IGNORE NULLS) OVER (PARTITION BY group_id, series_ix ORDER BY seq ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS pv,
  last_value(CASE WHEN value IS NOT NULL THEN seq END IGNORE NULLS) OVER (PARTITION BY group_id, series_ix ORDER BY seq ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS ps,
  first_value(value IGNORE NULLS) OVER (PARTITION BY group_id, series_ix ORDER BY seq ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS nv,
  first_value(CASE WHEN value IS NOT NULL THEN seq END IGNORE NULLS) OVER (PARTITION BY group_id, series_ix ORDER BY seq ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING) AS ns FROM h)"""
LINEAR = "r AS (SELECT group_id, seq, series_ix, truth, CASE WHEN value IS NOT NULL THEN value WHEN ps IS NOT NULL AND ns IS NOT NULL THEN pv + (nv - pv) * (seq - ps) / (ns - ps) ELSE {edge} END AS filled, value FROM nb)"
GAPPED = ONE + ", " + Z + ", " + mcar(None, 10, 20, 7) + ", " + HIDE.format(src="z")
FILLED = GAPPED + ", " + NEAR
CELL_FINAL = "SELECT group_id, CAST(seq AS BIGINT) AS seq, CAST(series_ix AS INTEGER) AS series_ix, round({v}, 6) + 0.0 AS value FROM {src}"


def fill(kind: str) -> str:
    if kind == "linear":
        return FILLED + ", " + LINEAR.format(edge="0.0") + " " + CELL_FINAL.format(v="filled", src="r WHERE value IS NULL")
    if kind == "nearest":
        return FILLED + ", " + LINEAR.format(edge="coalesce(pv, nv, 0.0)") + " " + CELL_FINAL.format(v="filled", src="r WHERE value IS NULL")
    if kind == "locf":
        return FILLED + " " + CELL_FINAL.format(v="CASE WHEN ps IS NOT NULL AND ns IS NOT NULL THEN pv ELSE coalesce(pv, nv, 0.0) END", src="nb WHERE value IS NULL")
    if kind == "zero":
        return GAPPED + " " + CELL_FINAL.format(v="0.0", src="h WHERE value IS NULL")
    return GAPPED + ", mm AS (SELECT *, avg(value) OVER (PARTITION BY group_id, series_ix) AS a FROM h) " + CELL_FINAL.format(v="coalesce(a, 0.0)", src="mm WHERE value IS NULL")


RECOVERED = FILLED + ", " + LINEAR.format(edge="0.0") + ", c AS (SELECT group_id, seq, series_ix, truth, filled AS value FROM r WHERE value IS NULL)"

#: Integer twin of the weekly panel: two columns in hundredths, centred by integer division.
INT = WEEK + """, i0 AS (SELECT seq, CAST(round(m2 * 100) AS BIGINT) AS a, CAST(round(m3) AS BIGINT) AS b FROM p1),
i AS (SELECT seq, a - (SELECT CAST(sum(a) AS BIGINT) // count(*) FROM i0) AS a, b - (SELECT CAST(sum(b) AS BIGINT) // count(*) FROM i0) AS b FROM i0)"""
TINY = "WITH {r}i AS (SELECT * FROM (VALUES (1, 5, 1), (2, -10, 5), (3, -9, 4), (4, 4, 6), (5, 2, -4)) v(seq, a, b))"
TINY7 = "WITH {r}i AS (SELECT * FROM (VALUES (1, 5, 1, -1), (2, -10, 5, 1), (3, -9, 4, 1), (4, 4, 6, -1), (5, 2, -4, -1), (6, 0, 2, 1), (7, 8, 7, 1)) v(seq, a, b, z0))"



def single_flip(z0: str = "1") -> str:
    """Steps of the one-flip search; a state is the rows flipped so far and the sums."""
    return f"""sf AS (
  SELECT 0 AS k, CAST([] AS BIGINT[]) AS fl, CAST(sum({z0} * a) AS HUGEINT) AS sa, CAST(sum({z0} * b) AS HUGEINT) AS sb FROM i
  UNION ALL
  SELECT k + 1, CASE WHEN list_contains(fl, w.seq) THEN list_filter(fl, lambda q: q <> w.seq) ELSE list_append(fl, w.seq) END, sa - 2 * w.z * w.a, sb - 2 * w.z * w.b
  FROM (SELECT k, fl, sa, sb, arg_max(struct_pack(seq := CAST(seq AS BIGINT), z := z, a := a, b := b), CAST(abs(v) AS HUGEINT) * 100000 - seq) AS w
    FROM (SELECT *, a * sa + b * sb - z * (CAST(a AS HUGEINT) * a + CAST(b AS HUGEINT) * b) AS v FROM
      (SELECT k, fl, sa, sb, seq, a, b, {z0} * CASE WHEN list_contains(fl, CAST(seq AS BIGINT)) THEN -1 ELSE 1 END AS z FROM sf, i)) WHERE z * v < 0 GROUP BY k, fl, sa, sb)),
  fin AS (SELECT * FROM sf WHERE k = (SELECT max(k) FROM sf))"""


SIGNS_FINAL = " SELECT CAST(seq AS BIGINT) AS seq, CAST({z0} * CASE WHEN list_contains(fl, CAST(seq AS BIGINT)) THEN -1 ELSE 1 END AS INTEGER) AS z FROM fin, i"


def anticipatory() -> str:
    """Steps of the look-ahead search from all ones, two a round: the look-ahead's sums, then its test or one flip."""
    state = "k, half, fl, sa, sb, ta, tb"
    return f"""an AS (
  SELECT 0 AS k, 0 AS half, CAST([] AS BIGINT[]) AS fl, CAST(sum(a) AS HUGEINT) AS sa, CAST(sum(b) AS HUGEINT) AS sb, CAST(0 AS HUGEINT) AS ta, CAST(0 AS HUGEINT) AS tb, 'open' AS how FROM i
  UNION ALL
  SELECT k + 1, 1 - half, CASE WHEN flips THEN CASE WHEN list_contains(fl, w.seq) THEN list_filter(fl, lambda q: q <> w.seq) ELSE list_append(fl, w.seq) END ELSE fl END,
    CASE WHEN flips THEN sa - 2 * w.z * w.a ELSE sa END, CASE WHEN flips THEN sb - 2 * w.z * w.b ELSE sb END, CASE WHEN half = 0 THEN ea ELSE ta END, CASE WHEN half = 0 THEN eb ELSE tb END,
    CASE WHEN half = 1 AND bad = 0 THEN 'plain' WHEN half = 1 AND bad_ahead = 0 THEN 'ahead' ELSE 'open' END
  FROM (SELECT *, half = 1 AND bad > 0 AND bad_ahead > 0 AS flips FROM
    (SELECT {state}, count(*) FILTER (WHERE z * v < 0) AS bad, count(*) FILTER (WHERE za * (a * ta + b * tb - za * q) < 0) AS bad_ahead, CAST(sum(za * a) AS HUGEINT) AS ea, CAST(sum(za * b) AS HUGEINT) AS eb,
      arg_max(struct_pack(seq := CAST(seq AS BIGINT), z := z, a := a, b := b), CASE WHEN z * v < 0 THEN CAST(abs(v) AS HUGEINT) * 100000 - seq ELSE CAST(-1000000 AS HUGEINT) END) AS w
    FROM (SELECT *, CASE WHEN v < 0 THEN -1 WHEN v > 0 THEN 1 ELSE z END AS za FROM
      (SELECT *, a * sa + b * sb - z * q AS v FROM
        (SELECT {state}, seq, a, b, CAST(a AS HUGEINT) * a + CAST(b AS HUGEINT) * b AS q, CASE WHEN list_contains(fl, CAST(seq AS BIGINT)) THEN -1 ELSE 1 END AS z FROM an, i WHERE how = 'open'))) GROUP BY {state}))),
  fin AS (SELECT * FROM an WHERE k = (SELECT max(k) FROM an)),
  fv AS (SELECT seq, z, a * sa + b * sb - z * (CAST(a AS HUGEINT) * a + CAST(b AS HUGEINT) * b) AS v, how FROM (SELECT *, CASE WHEN list_contains(fl, CAST(seq AS BIGINT)) THEN -1 ELSE 1 END AS z FROM fin, i))
  SELECT CAST(seq AS BIGINT) AS seq, CAST(CASE WHEN how = 'ahead' AND v < 0 THEN -1 WHEN how = 'ahead' AND v > 0 THEN 1 ELSE z END AS INTEGER) AS z FROM fv"""


def multiflip(start: str = "1") -> str:
    return f"""mf AS (
  SELECT 0 AS k, CAST(sum({start} * a) AS HUGEINT) AS sa, CAST(sum({start} * b) AS HUGEINT) AS sb, CAST(0 AS HUGEINT) AS pa, CAST(0 AS HUGEINT) AS pb FROM i
  UNION ALL
  SELECT k + 1, CAST(sum(CASE WHEN a * sa + b * sb < 0 THEN -a ELSE a END) AS HUGEINT), CAST(sum(CASE WHEN a * sa + b * sb < 0 THEN -b ELSE b END) AS HUGEINT), sa, sb
  FROM mf, i WHERE (sa <> pa OR sb <> pb) AND k < 100 GROUP BY k, sa, sb),
  fin AS (SELECT * FROM mf WHERE k = (SELECT max(k) FROM mf))"""


WEIGHTS = "v AS (SELECT seq, a, b, z, a * sa + b * sb - z * (CAST(a AS HUGEINT) * a + CAST(b AS HUGEINT) * b) AS v, sa, sb FROM (SELECT seq, a, b, 1 AS z, CAST((SELECT sum(a) FROM i) AS HUGEINT) AS sa, CAST((SELECT sum(b) FROM i) AS HUGEINT) AS sb FROM i))"


#: The z-scored weekly panel as y0(seq, x), a list a row.
WEEK_ROWS = "y0 AS (SELECT CAST(seq AS BIGINT) AS seq, list(value ORDER BY series_ix) AS x FROM z GROUP BY seq)"


def _vector(z: str, m: int = 10) -> str:
    return "[" + ", ".join(f"sum({z} * x[{i}])" for i in range(1, m + 1)) + "]"


def factor(j: int, rows: str, start: str = "1", m: int = 10) -> str:
    """f{j}(s, c, r): sums, centroid value and relevance of the multi-flip search over rows(seq, x), and y{j}, what is
    left of the rows. Where the start's sums vanish but for rounding, the row of greatest norm leads. Flips go on until the sums stand still, then the worst row alone flips until none disagrees; the
    largest entry of r is positive."""
    z = f"CASE WHEN list_dot_product(x, s) < 0 THEN -1 WHEN list_dot_product(x, s) > 0 THEN 1 ELSE {start} END"
    return f"""m{j} AS (
  SELECT 0 AS k, CASE WHEN sqrt(list_dot_product(s, s)) <= 1e-9 * size THEN lead ELSE s END AS s, CAST(NULL AS DOUBLE[]) AS p
  FROM (SELECT {_vector(f'({start})', m)} AS s, sum(sqrt(list_dot_product(x, x))) AS size, arg_max(x, list_dot_product(x, x)) AS lead FROM {rows})
  UNION ALL
  SELECT k + 1, {_vector(f'({z})', m)}, s FROM m{j}, {rows} WHERE k < 200 AND (p IS NULL OR list_distance(s, p) > 1e-9 * sqrt(list_dot_product(s, s))) GROUP BY k, s),
  e{j} AS (SELECT s FROM m{j} WHERE k = (SELECT max(k) FROM m{j})),
  z{j} AS (SELECT seq, x, {z} AS z0 FROM {rows}, e{j}),
  t{j} AS (
  SELECT 0 AS k, CAST([] AS BIGINT[]) AS fl, s FROM e{j}
  UNION ALL
  SELECT k + 1, CASE WHEN list_contains(fl, w.seq) THEN list_filter(fl, lambda q: q <> w.seq) ELSE list_append(fl, w.seq) END, list_transform(range(1, {m + 1}), lambda i: s[i] - 2 * w.z * w.x[i])
  FROM (SELECT k, fl, s, arg_max(struct_pack(seq := seq, z := z, x := x), abs(v)) AS w
    FROM (SELECT *, list_dot_product(x, s) - z * list_dot_product(x, x) AS v FROM
      (SELECT k, fl, s, seq, x, z0 * CASE WHEN list_contains(fl, seq) THEN -1 ELSE 1 END AS z FROM t{j}, z{j}))
    WHERE z * v < -1e-12 * sqrt(list_dot_product(x, x)) * sqrt(list_dot_product(s, s)) GROUP BY k, fl, s)),
  l{j} AS (SELECT s, sqrt(list_dot_product(s, s)) AS c, list_transform(s, lambda v: abs(v)) AS a FROM t{j} WHERE k = (SELECT max(k) FROM t{j})),
  f{j} AS (SELECT s, c, list_transform(s, lambda v: v / c * CASE WHEN s[list_position(a, list_max(a))] < 0 THEN -1 ELSE 1 END) AS r FROM l{j}),
  y{j} AS (SELECT seq, list_transform(range(1, {m + 1}), lambda i: x[i] - list_dot_product(x, r) * r[i]) AS x FROM {rows}, f{j})"""


def factors(keep: int, rows: str = "y0") -> str:
    return ", ".join(factor(j, rows if j == 1 else f"y{j - 1}") for j in range(1, keep + 1))


WEEK_FACTORS = WEEK.replace("WITH", "WITH RECURSIVE", 1) + ", " + Z + ", " + WEEK_ROWS + ", "


def all_factors(keep: int) -> str:
    return "fs AS (" + " UNION ALL ".join(f"SELECT {j} AS j, c, r FROM f{j}" for j in range(1, keep + 1)) + ")"


def warm_factors(cut: int, keep: int) -> str:
    """Factors of all rows, searched from the signs of the rows up to cut: fo{j} of those rows, then f{j}."""
    old = factors(keep, "yo").replace("m1 ", "mo1 ")
    for j in range(1, keep + 1):
        for name in "meztlfy":
            old = re.sub(rf"\b{name}{j}\b", f"{name}o{j}", old)
    # signs of old rows as their sums imply them, with the side of the named answer
    signs = ", ".join(f"CASE WHEN o.seq IS NULL THEN 1 WHEN list_dot_product(o.x{j}, (SELECT r FROM fo{j})) < 0 THEN -1 ELSE 1 END AS w{j}" for j in range(1, keep + 1))
    before = "bo AS (SELECT yo.seq, yo.x AS x1" + "".join(f", yo{j - 1}.x AS x{j}" for j in range(2, keep + 1)) + " FROM yo" + "".join(f" JOIN yo{j - 1} USING (seq)" for j in range(2, keep + 1)) + ")"
    new, rows = [], "ys"
    for j in range(1, keep + 1):
        step = factor(j, rows, f"w{j}")
        new.append(step.replace(f"y{j} AS (SELECT seq,", f"y{j} AS (SELECT seq, {', '.join(f'w{i}' for i in range(1, keep + 1))},"))
        rows = f"y{j}"
    return f"yo AS (SELECT * FROM y0 WHERE seq <= {cut}), {old}, {before}, ys AS (SELECT y0.seq, y0.x, {signs} FROM y0 LEFT JOIN bo o ON o.seq = y0.seq), " + ", ".join(new)


def rounds(count: int, intervals: str, m: int = 10) -> str:
    """h hides the intervals of z; g0 has first values in the gaps, and each round rebuilds gaps from one factor."""
    steps = [f"{HIDE.format(src='z')}, {NEAR}, {LINEAR.format(edge='0.0')}, g0 AS (SELECT CAST(seq AS BIGINT) AS seq, list(filled ORDER BY series_ix) AS x, list(value IS NULL ORDER BY series_ix) AS miss FROM r GROUP BY seq)"]
    for k in range(1, count + 1):
        start = "1" if k == 1 else f"CASE WHEN list_dot_product(x, (SELECT r FROM f{k - 1})) < 0 THEN -1 ELSE 1 END"
        steps.append(factor(k, f"g{k - 1}", start).rsplit(f",\n  y{k} AS", 1)[0])
        steps.append(f"g{k} AS (SELECT seq, list_transform(range(1, {m + 1}), lambda i: CASE WHEN miss[i] THEN list_dot_product(x, r) * r[i] ELSE x[i] END) AS x, miss FROM g{k - 1}, f{k})")
    return f"{intervals}, " + ", ".join(steps)


#: The weekly panel with a tip block of a tenth in its third series, a list a row: t the truth, miss what is hidden.
WEEK_TIP = WEEK.replace("WITH", "WITH RECURSIVE", 1) + ", " + Z + ", " + tip(3, 1, 10) + ", " + HIDE.format(src="z") + ", g0 AS (SELECT CAST(seq AS BIGINT) AS seq, list(truth ORDER BY series_ix) AS t, list(value IS NULL ORDER BY series_ix) AS miss FROM h GROUP BY seq)"
_OUT = "SELECT 'all' AS group_id, seq, CAST(3 AS INTEGER) AS series_ix, round(truth, 6) AS truth, round(value, 6) AS value FROM "

KNN = WEEK_TIP + """, d AS (SELECT a.seq, a.t[3] AS truth, b.t[3] AS near, row_number() OVER (PARTITION BY a.seq ORDER BY list_sum(list_transform(range(1, 11), lambda i: CASE WHEN a.miss[i] THEN 0 ELSE pow(a.t[i] - b.t[i], 2) END)), b.seq) AS k
  FROM g0 a JOIN g0 b ON list_contains(a.miss, true) AND NOT list_contains(b.miss, true)), m AS (SELECT seq, truth, avg(near) AS value FROM d WHERE k <= 5 GROUP BY 1, 2) """ + _OUT + "m"

#: Of the third series, a step a row: the predictor's weights, the last three values, and its guess.
AR = WEEK_TIP + """, x AS (SELECT seq, t[3] AS truth, miss[3] AS gone FROM g0), ar AS (
  SELECT CAST(3 AS BIGINT) AS seq, [1 / 3.0::DOUBLE, 1 / 3.0::DOUBLE, 1 / 3.0::DOUBLE] AS w, (SELECT list(truth ORDER BY seq) FROM x WHERE seq <= 3) AS past, CAST(NULL AS DOUBLE) AS value
  UNION ALL
  SELECT seq, CASE WHEN gone THEN w ELSE list_transform(moved, lambda v: v / greatest(1.0, sqrt(list_dot_product(moved, moved)))) END, [past[2], past[3], CASE WHEN gone THEN guess ELSE truth END], guess
  FROM (SELECT *, list_transform(range(1, 4), lambda i: w[i] - 0.1 / sqrt(seq - 1) * (guess - truth) * past[i]) AS moved FROM
    (SELECT x.seq, w, past, truth, gone, list_dot_product(w, past) AS guess FROM ar JOIN x ON x.seq = ar.seq + 1)))
  """ + _OUT + "(SELECT x.seq, truth, value FROM x JOIN ar USING (seq) WHERE gone)"
