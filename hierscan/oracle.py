"""SQL for DuckDB that gives the same rows as the registered queries: common table expressions with the levels unrolled."""

from __future__ import annotations

EVENTS = ("events", "datediff('day', DATE '1970-01-01', CAST(ts AS DATE)) * 24 + hour(ts)", "round(value * 100)")
LINEITEM = ("lineitem", "datediff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE))", "round(l_quantity)")
ORDERS = ("orders", "datediff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE))", "round(o_totalprice * 100)")
NATION_JOIN = "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"
WEEKS = "CAST(floor((datediff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) + 3) / 7) AS BIGINT)"
NATIONS = (NATION_JOIN, WEEKS, "round(o_totalprice * 100)")
REGIONS = (NATION_JOIN, ORDERS[1], ORDERS[2])


def series(source: tuple[str, str, str], key: str = "'s'", channel: str = "0") -> str:
    """CTEs up to s(series_id, channel, t, v), zero-filled."""
    table, slot, value = source
    return f"""
src AS MATERIALIZED (SELECT CAST({key} AS VARCHAR) AS series_id, CAST({channel} AS INT) AS channel, CAST({slot} AS BIGINT) AS slot, CAST({value} AS DOUBLE) AS v FROM {table}),
ends AS (SELECT min(slot) AS a, max(slot) AS z FROM src),
summed AS (SELECT series_id, channel, slot - (SELECT a FROM ends) AS t, sum(v) AS v FROM src GROUP BY ALL),
grid AS (SELECT series_id, channel, unnest(range(0, (SELECT z - a + 1 FROM ends))) AS t FROM (SELECT DISTINCT series_id, channel FROM src)),
s AS MATERIALIZED (SELECT series_id, channel, CAST(t AS BIGINT) AS t, coalesce(summed.v, 0.0) AS v FROM grid LEFT JOIN summed USING (series_id, channel, t))"""


def windows(m: int, stride: int = 1, policy: str = "none") -> str:
    """CTE w(series_id, i, start, x) of a univariate s."""
    raw = f"""
w0 AS (SELECT series_id, t AS start, list(v) OVER (PARTITION BY series_id ORDER BY t ROWS BETWEEN CURRENT ROW AND {m - 1} FOLLOWING) AS x FROM s),
w1 AS MATERIALIZED (SELECT series_id, start // {stride} AS i, start, x FROM w0 WHERE len(x) = {m} AND start % {stride} = 0)"""
    scaled = {
        "none": "x",
        "zscore": "list_transform(x, lambda v: round(CASE WHEN sd > 0 THEN (v - mu) / sd ELSE 0 END * 10000))",
        "minmax": "list_transform(x, lambda v: round(CASE WHEN hi > lo THEN (v - lo) / (hi - lo) ELSE 0 END * 10000))",
        "unit": "list_transform(x, lambda v: round(CASE WHEN nm > 0 THEN v / nm ELSE 0 END * 10000))",
    }[policy]
    return raw + f""",
w AS MATERIALIZED (SELECT series_id, i, start, {scaled} AS x FROM (SELECT *, list_sum(x) / {m} AS mu, list_min(x) AS lo, list_max(x) AS hi, sqrt(list_sum(list_transform(x, lambda v: v * v))) AS nm,
  sqrt(list_sum(list_transform(x, lambda v: (v - list_sum(x) / {m}) * (v - list_sum(x) / {m}))) / {m}) AS sd FROM w1))"""


def multi_windows(m: int) -> str:
    """CTE w of a multivariate s whose channels are standardised, channel-major."""
    return f"""
st AS (SELECT series_id, channel, avg(v) AS mu, stddev_pop(v) AS sd FROM s GROUP BY ALL),
zs AS MATERIALIZED (SELECT series_id, channel, t, round(round(CASE WHEN sd > 0 THEN (v - mu) / sd ELSE 0 END, 4) * 10000) AS v FROM s JOIN st USING (series_id, channel)),
wc AS (SELECT series_id, channel, t AS start, list(v) OVER (PARTITION BY series_id, channel ORDER BY t ROWS BETWEEN CURRENT ROW AND {m - 1} FOLLOWING) AS x FROM zs),
w AS MATERIALIZED (SELECT series_id, start AS i, start, flatten(list(x ORDER BY channel)) AS x FROM wc WHERE len(x) = {m} GROUP BY series_id, start)"""


def levels(depth: int, k_target: int = 1, tie: str = "printed", select: str = "root") -> str:
    """CTEs n0.. (nearest other), k0.. (in-degree), p0.. (pointer), r1.. (references), q1.. (scores)."""
    out = ["r0 AS MATERIALIZED (SELECT series_id, i, x FROM w)"]
    for a in range(depth):
        even = "least(n.i, n.nn)" if tie == "printed" else "CASE WHEN back.nn = n.i AND n.i < n.nn THEN n.i ELSE n.nn END"
        out.append(f"""
n{a} AS MATERIALIZED (SELECT series_id, i, e.j AS nn, e.d AS d FROM (
  SELECT a.series_id, a.i, min({{'d': list_distance(a.x, b.x), 'j': b.i}}) AS e FROM r{a} a JOIN r{a} b ON a.series_id = b.series_id AND a.i <> b.i
  WHERE a.series_id IN (SELECT series_id FROM r{a} GROUP BY series_id HAVING count(*) > {k_target}) GROUP BY a.series_id, a.i)),
k{a} AS MATERIALIZED (SELECT n.series_id, n.i, count(o.i) AS k FROM n{a} n LEFT JOIN n{a} o ON o.series_id = n.series_id AND o.nn = n.i GROUP BY n.series_id, n.i),
p{a} AS MATERIALIZED (SELECT n.series_id, n.i, CASE WHEN other.k > own.k THEN n.nn WHEN other.k < own.k THEN n.i ELSE {even} END AS j
  FROM n{a} n JOIN k{a} own ON own.series_id = n.series_id AND own.i = n.i JOIN k{a} other ON other.series_id = n.series_id AND other.i = n.nn
  JOIN n{a} back ON back.series_id = n.series_id AND back.i = n.nn)""")
        if select == "root":
            out.append(f"r{a + 1} AS MATERIALIZED (SELECT r.series_id, r.i, r.x FROM r{a} r JOIN p{a} p ON p.series_id = r.series_id AND p.i = r.i AND p.j = r.i)")
        else:
            out.append(roots(a))
            out.append(f"""
sum{a} AS (SELECT x.series_id, x.p, x.i, sum(list_distance(rx.x, ry.x)) AS total FROM g{a} x JOIN g{a} y ON x.series_id = y.series_id AND x.p = y.p
  JOIN r{a} rx ON rx.series_id = x.series_id AND rx.i = x.i JOIN r{a} ry ON ry.series_id = y.series_id AND ry.i = y.i GROUP BY ALL),
r{a + 1} AS MATERIALIZED (SELECT r.series_id, r.i, r.x FROM r{a} r JOIN (SELECT series_id, p, min({{'d': total, 'i': i}}) AS b FROM sum{a} GROUP BY ALL) c ON c.series_id = r.series_id AND c.b.i = r.i)""")
        out.append(f"""
q{a + 1} AS MATERIALIZED (SELECT series_id, i, e.j AS ref, e.d AS q FROM (
  SELECT a.series_id, a.i, min({{'d': list_distance(a.x, b.x), 'j': b.i}}) AS e FROM w a JOIN r{a + 1} b ON a.series_id = b.series_id GROUP BY a.series_id, a.i))""")
    return ",\n".join(out)


def roots(a: int, rounds: int = 7) -> str:
    """CTE g: pointers of level a followed to their end by doubling."""
    parts, last = [], f"p{a}"
    for r in range(rounds):
        parts.append(f"g{a}_{r} AS MATERIALIZED (SELECT x.series_id, x.i, y.j FROM {last} x JOIN {last} y ON x.series_id = y.series_id AND x.j = y.i)")
        last = f"g{a}_{r}"
    return ",\n".join(parts) + f",\ng{a} AS MATERIALIZED (SELECT series_id, i, j AS p FROM {last})"


def scores(depth: int, include_l0: bool = True) -> str:
    parts = (["SELECT series_id, 0 AS level, i, d AS q, nn AS ref FROM n0"] if include_l0 else []) + [f"SELECT series_id, {a} AS level, i, q, ref FROM q{a}" for a in range(1, depth + 1)]
    return "sc AS MATERIALIZED (" + " UNION ALL ".join(parts) + ")"


Z = """
ls AS (SELECT series_id, level, avg(q) AS mu, stddev_pop(q) AS sigma FROM sc GROUP BY ALL),
z AS MATERIALIZED (SELECT series_id, level, i, CASE WHEN sigma > 0 THEN (q - mu) / sigma ELSE 0 END AS z FROM sc JOIN ls USING (series_id, level)),
fused AS MATERIALIZED (SELECT series_id, i, max(z) AS s, min({'z': -z, 'level': level}).level AS argmax_level FROM z GROUP BY ALL)"""


def timeline(m: int, value: str = "fused", column: str = "s") -> str:
    """CTE tl(series_id, t, z)."""
    return f"""
tl AS MATERIALIZED (SELECT series_id, t, avg(v) OVER (PARTITION BY series_id ORDER BY t RANGE BETWEEN {m - 1} PRECEDING AND CURRENT ROW) AS z
  FROM (SELECT p.series_id, p.t, f.v FROM (SELECT DISTINCT series_id, t FROM s) p LEFT JOIN (SELECT w.series_id, w.start AS t, {column} AS v FROM {value} JOIN w USING (series_id, i)) f USING (series_id, t)))"""


TIMELINE = "SELECT series_id, t, round(z, 6) AS z FROM tl"


def detector(source=EVENTS, m: int = 16, depth: int = 8, stride: int = 1, policy: str = "none", k_target: int = 1, tie: str = "printed", select: str = "root", include_l0: bool = True, key: str = "'s'", channel: str = "0", multi: bool = False, final: str = TIMELINE, more: str = "") -> str:
    """A whole detector as one statement; `final` selects from its CTEs, `more` adds some before it."""
    w = multi_windows(m) if multi else windows(m, stride, policy)
    return ",".join([f"WITH {series(source, key, channel)}", w, levels(depth, k_target, tie, select), scores(depth, include_l0), Z, timeline(m)]) + more + "\n" + final
