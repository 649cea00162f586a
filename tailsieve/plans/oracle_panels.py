"""DuckDB text of the workloads' panels, with the width of a cell."""

from __future__ import annotations

from tailsieve.sources.workloads import CELLS, LAYOUTS

_DAY = "date_diff('day', DATE '1970-01-01', {}::DATE)"
RAW = {
    "w5": f"""raw AS (SELECT c_nationkey::BIGINT AS s, ({_DAY.format('o_orderdate')} - (SELECT min({_DAY.format('o_orderdate')}) FROM orders)) // {{WIDTH}} AS t, o_totalprice AS v
  FROM orders JOIN customer ON o_custkey = c_custkey WHERE c_nationkey < 8)""",
    "w6": """raw AS (SELECT user_id % 7 AS s, floor(epoch(ts))::BIGINT // {WIDTH} - (SELECT min(floor(epoch(ts)))::BIGINT // {WIDTH} FROM events) AS t,
  sqrt(value * value + k * k + pow(hour(ts), 2)) AS v FROM (SELECT *, json_extract_string(props, '$.k')::DOUBLE AS k FROM events))""",
    "w7": f"""brands AS (SELECT p_brand, row_number() OVER (ORDER BY p_brand) - 1 AS s FROM (SELECT DISTINCT p_brand FROM part) ORDER BY p_brand LIMIT 20),
raw AS (SELECT s, (d - f) // {{WIDTH}} AS t, l_quantity AS v FROM (SELECT l_partkey, l_quantity, {_DAY.format('l_shipdate')} AS d, (SELECT min({_DAY.format('l_shipdate')}) FROM lineitem) AS f FROM lineitem)
  JOIN part ON p_partkey = l_partkey JOIN brands USING (p_brand) WHERE d < f + 1500 * {{WIDTH}})""",
}
RAW["w1"] = RAW["w5"]


def cells(name: str, width: int | None = None) -> str:
    p = LAYOUTS[name].p
    return f"""{RAW[name].replace("{WIDTH}", str(width or CELLS[name]))},
sums AS (SELECT t, s, sum(v) AS v FROM raw GROUP BY t, s),
cells AS (SELECT t, s, coalesce(v, 0.0) AS v FROM (SELECT unnest(generate_series(0, max(t))) AS t FROM sums) CROSS JOIN (SELECT unnest(generate_series(0, {p - 1})) AS s) LEFT JOIN sums USING (t, s)),
stat AS (SELECT s, avg(v) AS m, stddev_pop(v) AS sd FROM cells GROUP BY s),
z AS (SELECT t, s, CASE WHEN sd > 0 THEN (v - m) / sd ELSE 0.0 END AS z FROM cells JOIN stat USING (s))"""


def truth_rows(name: str) -> str:
    layout = LAYOUTS[name]
    return ", ".join(f"({w}, {b}, {lo}, {hi})" for w, b, lo, hi in layout.windows())


def panel(name: str, kind: str = "burst", width: int | None = None) -> str:
    """CTEs ending in panel(t, s, x) and win(window_id, interval_id, lo, hi)."""
    layout = LAYOUTS[name]
    arms = ""
    for b, (lo, n) in enumerate(layout.intervals):
        size = layout.size
        if name == "w1":
            lo, n, size = 24, 18, 18
        q = f"(t - {lo})"
        a = {"ramp": f"4.0::DOUBLE * ({q} % {size}) / {size - 1}", "shift": f"4.0::DOUBLE * (({q} // {size // 4}) % 2)", "burst": "2.5::DOUBLE * z", "flip": "-4 * sin(2 * 3.141592653589793::DOUBLE * t / 15)", "none": "0"}[kind]
        arms = f"WHEN {q} >= 0 AND {q} < {n} AND s IN ({', '.join(map(str, layout.planted(b)))}) THEN {a} " + arms
    return f"""{cells(name, width)},
panel AS (SELECT t, s, 0.5::DOUBLE * z + 2 * sin(2 * 3.141592653589793::DOUBLE * t / 15) + CASE {arms}ELSE 0 END AS x FROM z),
win(window_id, interval_id, lo, hi) AS (VALUES {truth_rows(name)}),
w AS (SELECT window_id::BIGINT AS window_id, interval_id, t, s, x FROM panel JOIN win ON t >= lo AND t < hi)"""


def corr(name: str, kind: str = "burst") -> str:
    return f"""{panel(name, kind)},
g AS (SELECT a.window_id, a.s AS i, b.s AS j, count(*) AS n, covar_pop(a.x, b.x) * count(*) AS g FROM w a JOIN w b ON a.window_id = b.window_id AND a.t = b.t AND a.s <= b.s GROUP BY 1, 2, 3),
c AS (SELECT p.window_id, p.i, p.j, p.g / sqrt(a.g * b.g) AS corr FROM g p JOIN g a ON a.window_id = p.window_id AND a.i = p.i AND a.j = p.i JOIN g b ON b.window_id = p.window_id AND b.i = p.j AND b.j = p.j WHERE p.i < p.j)"""


def truth(name: str) -> str:
    layout = LAYOUTS[name]
    arms = " ".join(f"WHEN interval_id = {b} AND s IN ({', '.join(map(str, layout.planted(b)))}) THEN 1" for b in range(len(layout.intervals)))
    return f"tr AS (SELECT window_id::BIGINT AS window_id, s AS source_id, CASE {arms} ELSE 0 END AS is_abnormal FROM win CROSS JOIN (SELECT unnest(generate_series(0, {layout.p - 1})) AS s))"


def clean(name: str) -> str:
    """CTEs behind corr() ending in cc(window_id, i, j, corr), correlations of the windows without anything planted."""
    return """pc AS (SELECT t, s, 0.5::DOUBLE * z + 2 * sin(2 * 3.141592653589793::DOUBLE * t / 15) AS x FROM z),
wc AS (SELECT window_id::BIGINT AS window_id, t, s, x FROM pc JOIN win ON t >= lo AND t < hi),
cc AS (SELECT a.window_id, a.s AS i, b.s AS j, corr(a.x, b.x) AS corr FROM wc a JOIN wc b ON a.window_id = b.window_id AND a.t = b.t AND a.s < b.s GROUP BY 1, 2, 3)"""
