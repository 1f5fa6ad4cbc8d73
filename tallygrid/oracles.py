"""DuckDB SQL for the registered queries: each recomputes a state's definition as a set.

Hash coefficients, published factors and planned sizes come from the package as values; no state or fold does.
"""

from __future__ import annotations


from tallygrid import experiments, run_oracles
from tallygrid.functions.hashing import P, family
from tallygrid.operators.geometric import CORRECTION
from tallygrid.operators.interval import KthMinAveraged
from tallygrid.operators.level_sample import LevelSample
from tallygrid.operators.multires import BEST_LOAD
from tallygrid.operators.registers import ALL_REGISTERS, SMALLER_REGISTERS
from tallygrid.plans import planning
from tallygrid.queries import CAMPAIGNS, M_LARGE, M_MIDDLE, M_SMALL

TRAFFIC = """(SELECT o_orderdate::DATE AS day, n_nationkey AS nation, n_regionkey AS region, o_custkey AS id
 FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey)"""
TRAVELLING = """(SELECT l_shipdate::DATE AS day, n_nationkey AS nation, n_regionkey AS region, l_orderkey AS id
 FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey)"""
VISITORS = "(SELECT ts::DATE AS day, user_id AS id, event_type FROM events)"


def e(x: str) -> str:
    """The canonical id."""
    return f"('0x' || substr(md5(({x})::VARCHAR), 1, 15))::BIGINT"


def pair(x: str, y: str) -> str:
    return e(f"length(({x})::VARCHAR)::VARCHAR || ':' || ({x})::VARCHAR || length(({y})::VARCHAR)::VARCHAR || ':' || ({y})::VARCHAR")


def h(id_sql: str, k: int = 0, of: int = 1, seed: int = 1) -> str:
    f = family(of, seed)[k]
    return f"(({f.a}::HUGEINT * {id_sql} + {f.b}::HUGEINT) % {P}::HUGEINT)::BIGINT"


def t0(x: str) -> str:
    return f"(CASE WHEN {x} = 0 THEN 61 ELSE bit_count(({x} & (-{x})) - 1)::INT END)"


def est(ones: str, m: int) -> str:
    return f"round(-{m}::DOUBLE * ln(greatest({m}::DOUBLE - {ones}, 0.5) / {m}), 4)"


def occupancy(source: str, id_sql: str, m: int, by: str = "", label: str = "", sets: str = "") -> str:
    """Distinct places per group."""
    keys = f"{by}, " if by else ""
    group = f"GROUP BY {sets or by}" if (by or sets) else ""
    return f"SELECT {label or keys}{est('count(DISTINCT p)', m)} AS estimate FROM (SELECT {keys}{h(id_sql)} % {m} AS p FROM {source} WHERE {id_sql} IS NOT NULL) {group}"


DAY = "day::VARCHAR AS day, "
MONTH = f"(SELECT *, date_trunc('month', day)::DATE AS month FROM {TRAFFIC})"
LINE = e("l_orderkey")
CUST = e("o_custkey")


def slots(of: int, id_sql: str, table: str, value: str) -> str:
    """Rows (slot, x) for copies: every id with every hash."""
    return " UNION ALL ".join(f"SELECT {k} AS slot, {value.format(h=h(id_sql, k, of))} AS x FROM {table}" for k in range(of))


def lowest_unset(source: str) -> str:
    """Per slot the least bit that no id has: the least of 0..62 not among the distinct bits."""
    return f"(SELECT slot, min(b) AS t FROM (SELECT DISTINCT slot FROM {source}) s CROSS JOIN range(63) r(b) WHERE NOT EXISTS (SELECT 1 FROM {source} o WHERE o.slot = s.slot AND o.x = r.b) GROUP BY slot)"


def geometric(cte: str, slots_n: int, averaged: bool, plus: int = 0) -> str:
    times = slots_n if averaged else 1
    return f"WITH o AS (SELECT DISTINCT slot, least(x, 61) AS x FROM ({cte})) SELECT round({CORRECTION} * pow(2.0, coalesce(sum(t), 0) / {slots_n}.0 + {plus}) * {times}, 4) AS estimate FROM {lowest_unset('o')}"


def picked(n: int, table: str, id_sql: str, value: str) -> str:
    return f"SELECT {h(id_sql, 0, 2)} % {n} AS slot, {value.format(h=h(id_sql, 1, 2))} AS x FROM {table}"


def _level(most: int, kept: str) -> str:
    return f"""WITH s AS (SELECT DISTINCT {t0(h(LINE, 0, 2))} AS t, {kept} AS kept FROM lineitem),
c AS (SELECT j, (SELECT count(*) FROM s WHERE t >= j) AS n FROM range(63) r(j)),
l AS (SELECT min(j) AS j FROM c WHERE n <= {most})
SELECT round(n * pow(2.0, c.j), 4) AS estimate FROM c JOIN l ON c.j = l.j"""


_SIGNATURES = LevelSample(scale=576, signature=True).signatures()
_REG = f"SELECT slot, max(x) AS rank FROM ({picked(64, 'lineitem', LINE, t0('{h}') + ' + 1')}) GROUP BY slot"
_CAP = (1 << planning.register_bits(15_000, 64)) - 1
_KTH = f"""SELECT slot, count(*) AS n, (max(x) + 1)::DOUBLE / {P}.0::DOUBLE AS u FROM
(SELECT slot, x, row_number() OVER (PARTITION BY slot ORDER BY x) AS r FROM (SELECT DISTINCT slot, x FROM ({picked(16, 'lineitem', LINE, '{h}')}))) WHERE r <= 8 GROUP BY slot"""
_KMIN = f"SELECT slot, CASE WHEN count(*) < 96 THEN count(*)::DOUBLE ELSE 96 / ((max(x) + 1)::DOUBLE / {P}.0::DOUBLE) END AS n FROM (SELECT slot, x, dense_rank() OVER (PARTITION BY slot ORDER BY x) AS r FROM (SELECT DISTINCT slot, x FROM ({{src}}))) WHERE r <= 96 GROUP BY slot"
_MR = f"""WITH p AS (SELECT DISTINCT least({t0(h(LINE, 0, 2))}, 3) AS level, {h(LINE, 1, 2)} % {M_SMALL} AS p FROM lineitem),
l AS (SELECT level, count(*) AS ones, -{M_SMALL}::DOUBLE * ln(greatest({M_SMALL}::DOUBLE - count(*), 0.5) / {M_SMALL}) AS n FROM p GROUP BY level)"""
_MR_PICK = f"""{_MR}, s AS (SELECT *, sum(n) OVER (ORDER BY level DESC) AS upto, max((ones >= {M_SMALL})::INT) OVER (ORDER BY level DESC) AS full_above FROM l)
SELECT round(upto * pow(2.0, level), 4) AS estimate FROM s ORDER BY CASE WHEN full_above = 0 THEN abs({{load}} / {M_SMALL} - {BEST_LOAD}) ELSE 1e6 - level END, level LIMIT 1"""
_SAMPLE = f"(SELECT l_partkey, count(*) AS c FROM lineitem WHERE {pair('l_orderkey', 'l_linenumber')} % 1000 < 100 GROUP BY l_partkey)"
_YEARS = "WHERE year(o_orderdate) IN (1996, 1997)"


_ONE_DAY = f"(SELECT * FROM {TRAFFIC} WHERE day = DATE '1996-03-05')"
_VISITOR, _X = h(e("id")), h("x")


def _year(y: int) -> str:
    return f"-{M_MIDDLE}::DOUBLE * ln(greatest({M_MIDDLE}::DOUBLE - (SELECT count(DISTINCT {h(CUST)} % {M_MIDDLE}) FROM orders WHERE year(o_orderdate) IN ({y})), 0.5) / {M_MIDDLE})"


ORACLES: dict[str, str] = {
    "exact_distinct_multi": "SELECT count(DISTINCT l_orderkey) AS n_l_orderkey, count(DISTINCT l_partkey) AS n_l_partkey, count(DISTINCT l_suppkey) AS n_l_suppkey FROM lineitem",
    "exact_sorted_runs": "SELECT count(DISTINCT l_orderkey) AS n FROM lineitem",
    "occupancy_events_user": occupancy("events", e("user_id"), M_SMALL, "event_type"),
    "occupancy_orders_cust": occupancy("orders", CUST, planning.occupancy_params(15_000, rho=5.0), "o_orderpriority"),
    "occupancy_lineitem_order": occupancy("lineitem", LINE, M_LARGE),
    "occupancy_by_day": occupancy(VISITORS, e("id"), M_SMALL, "day", DAY),
    "occupancy_by_week": occupancy(f"(SELECT date_trunc('week', day)::DATE AS week, id FROM {VISITORS})", e("id"), M_SMALL, "week", "week::VARCHAR AS week, "),
    "occupancy_by_month_region": occupancy(MONTH, e("id"), M_MIDDLE, "month, region", "month::VARCHAR AS month, region, "),
    "occupancy_grouping_sets": occupancy(MONTH, e("id"), M_MIDDLE, "month, region", "month::VARCHAR AS month, coalesce(region, -1) AS region, ", "GROUPING SETS ((month, region), (month), (region), ())"),
    "occupancy_merge_years": occupancy("lineitem", LINE, M_LARGE),
    "occupancy_urls": occupancy("pages", e("url"), M_SMALL),
    "occupancy_url_hosts": occupancy("(SELECT split_part(url, '/', 3) AS host FROM pages)", e("host"), M_SMALL),
    "occupancy_text": occupancy("documents", e("text"), M_MIDDLE, "lang"),
    "occupancy_composite": occupancy("lineitem", pair("l_orderkey", "l_linenumber"), M_LARGE),
    "occupancy_conversations": occupancy("conversations", pair("conv_id", "turn"), M_SMALL),
    "occupancy_json_k": occupancy("(SELECT event_type, json_extract_string(props, '$.k') AS k FROM events)", e("k"), M_SMALL, "event_type"),
    "occupancy_sliding_7d": f"""SELECT d.day::VARCHAR AS last, {est('count(DISTINCT p)', M_SMALL)} AS estimate FROM (SELECT DISTINCT day FROM {VISITORS}) d
JOIN (SELECT day, {h(e('id'))} % {M_SMALL} AS p FROM {VISITORS}) v ON v.day BETWEEN d.day - 6 AND d.day GROUP BY d.day""",
    "occupancy_sliding_last_seen": occupancy(f"(SELECT id FROM {VISITORS} WHERE day > DATE '2024-01-30' - 7)", e("id"), M_SMALL),
    "occupancy_chunk_layout": occupancy("lineitem", e("l_partkey"), M_LARGE),
    "occupancy_folded": f"SELECT {est('count(DISTINCT p)', M_LARGE)} AS estimate FROM (SELECT ({h(LINE)} % {2 * M_LARGE}) % {M_LARGE} AS p FROM lineitem)",
    "occupancy_images": f"SELECT round(avg(n), 4) AS estimate FROM (SELECT -{M_SMALL}::DOUBLE * ln(greatest({M_SMALL}::DOUBLE - count(DISTINCT x), 0.5) / {M_SMALL}) AS n FROM ({slots(4, CUST, 'orders', '{h} % ' + str(M_SMALL))}) GROUP BY slot)",
    "geometric_single": geometric(slots(1, LINE, "lineitem", t0("{h}")), 1, False),
    "geometric_copies": geometric(slots(16, LINE, "lineitem", t0("{h}")), 16, False),
    "geometric_averaged": geometric(picked(64, "lineitem", LINE, t0("{h}")), 64, True),
    "geometric_as_printed": geometric(picked(64, "lineitem", LINE, t0("{h}")), 64, True, 1),
    "max_trail": f"SELECT o_orderstatus, round(pow(2.0, max({t0(h(CUST))})), 4) AS estimate FROM orders GROUP BY o_orderstatus",
    "trail_registers": f"SELECT round({ALL_REGISTERS} * 64 * pow(2.0, sum(rank) / 64.0), 4) AS estimate FROM ({_REG})",
    "trail_registers_small": f"SELECT round({ALL_REGISTERS} * 64 * pow(2.0, sum(least(rank, {_CAP})) / 64.0), 4) AS estimate FROM ({_REG})",
    "trail_registers_truncated": f"SELECT round({SMALLER_REGISTERS} * 44 * pow(2.0, sum(rank) / 44.0), 4) AS estimate FROM (SELECT coalesce(rank, 0) AS rank FROM range(64) s(i) LEFT JOIN ({_REG}) g ON g.slot = s.i ORDER BY 1 LIMIT 44)",
    "min_image": f"SELECT round(16 / sum(u) - 1, 4) AS estimate FROM (SELECT (min(x) + 1)::DOUBLE / {P}.0::DOUBLE AS u FROM ({slots(16, CUST, 'orders', '{h}')}) GROUP BY slot)",
    "min_image_exponential": f"SELECT round(15 / sum(-ln(1 - u)), 4) AS estimate FROM (SELECT (min(x) + 1)::DOUBLE / {P}.0::DOUBLE AS u FROM ({slots(16, CUST, 'orders', '{h}')}) GROUP BY slot)",
    "k_min_sample": f"SELECT round(n, 4) AS estimate FROM ({_KMIN.format(src=slots(1, LINE, 'lineitem', '{h}'))})",
    "k_min_median": f"SELECT round(median(n), 4) AS estimate FROM ({_KMIN.format(src=slots(5, LINE, 'lineitem', '{h}'))})",
    "kth_min_log": f"SELECT round(exp(-sum(ln(u)) / 16.0) * {KthMinAveraged(16, 8).factor()!r}, 4) AS estimate FROM ({_KTH})",
    "kth_min_inverse": f"SELECT round(sum(1 / u) * 7.0, 4) AS estimate FROM ({_KTH})",
    "kth_min_sqrt": f"SELECT round(pow(sum(1 / sqrt(u)) / 16.0, 2) * {KthMinAveraged(16, 8, 'sqrt').factor()!r}, 4) AS estimate FROM ({_KTH})",
    "zero_bucket_ratio": f"""WITH t AS (SELECT slot, max(x) AS top FROM ({slots(33, CUST, 'orders', t0('{h}'))}) GROUP BY slot),
w AS (SELECT top + 1 AS j0 FROM t WHERE slot = 32),
c AS (SELECT j, (SELECT count(*) FROM t WHERE top >= j AND slot < 32) AS hit FROM range(1, 62) r(j)),
b AS (SELECT c.j, c.hit FROM c, w WHERE hit > 0 AND hit < 32 ORDER BY abs(j - j0), j DESC LIMIT 1)
SELECT round(ln(1 - hit / 32.0::DOUBLE) / ln(1 - pow(2.0, -j)), 4) AS estimate FROM b""",
    "level_sample": _level(192, LINE),
    "level_sample_signature": _level(576, f"{h(LINE, 1, 2)} % {_SIGNATURES}"),
    "level_sample_rows": f"""WITH s AS (SELECT DISTINCT o_custkey, {t0(h(CUST, 0, 2))} AS t FROM orders),
c AS (SELECT j, (SELECT count(*) FROM s WHERE t >= j) AS n FROM range(63) r(j)),
l AS (SELECT min(j) AS j FROM c WHERE n <= 192),
r AS (SELECT o.o_custkey, o_orderpriority, row_number() OVER (PARTITION BY o.o_custkey ORDER BY {e('o_orderkey')}) AS r FROM orders o JOIN s ON s.o_custkey = o.o_custkey, l WHERE s.t >= l.j)
SELECT round(count(DISTINCT o_custkey) * pow(2.0, (SELECT j FROM l)), 4) AS estimate FROM r WHERE r <= 3 AND o_orderpriority = '1-URGENT'""",
    "multires": _MR_PICK.format(load="n"),
    "multires_cumulative": _MR_PICK.format(load="upto"),
    "multires_levels": f"{_MR} SELECT level, ones, round(n, 4) AS n FROM l",
    "multires_split4": f"""WITH p AS (SELECT DISTINCT least({t0(h(LINE, 0, 2))} // 2, 2) AS level, {h(LINE, 1, 2)} % {M_SMALL} AS p FROM lineitem),
l AS (SELECT level, count(*) AS ones, -{M_SMALL}::DOUBLE * ln(greatest({M_SMALL}::DOUBLE - count(*), 0.5) / {M_SMALL}) AS n FROM p GROUP BY level),
s AS (SELECT *, sum(n) OVER (ORDER BY level DESC) AS upto, max((ones >= {M_SMALL})::INT) OVER (ORDER BY level DESC) AS full_above FROM l)
SELECT round(upto * pow(4.0, level), 4) AS estimate FROM s ORDER BY CASE WHEN full_above = 0 THEN abs(n / {M_SMALL} - {BEST_LOAD}) ELSE 1e6 - level END, level LIMIT 1""",
    "occupancy_net": f"SELECT {est('count(*)', M_MIDDLE)} AS estimate FROM (SELECT {h(CUST)} % {M_MIDDLE} AS p FROM orders GROUP BY p HAVING count(*) FILTER (o_orderstatus <> 'F') > 0)",
    "sampling_scaleup": f"SELECT round(count(*) / 0.1::DOUBLE, 4) AS estimate FROM {_SAMPLE}",
    "sampling_sqrt": f"SELECT round(count(*) FILTER (c = 1) * sqrt(10.0::DOUBLE) + count(*) FILTER (c > 1), 4) AS estimate FROM {_SAMPLE}",
    "sampling_frequencies": f"SELECT round(count(*) + count(*) FILTER (c = 1) * (count(*) FILTER (c = 1) - 1) / (2.0::DOUBLE * (count(*) FILTER (c = 2) + 1)), 4) AS estimate FROM {_SAMPLE}",
    "lattice_leaf": occupancy(TRAFFIC, e("id"), M_MIDDLE, "day, nation", "day::VARCHAR AS day, nation, "),
    "lattice_path_month_region": occupancy(MONTH, e("id"), M_MIDDLE, "month, region", "month::VARCHAR AS month, region, "),
    "lattice_cache_vs_leaf": "SELECT 0::BIGINT AS different",
    "lattice_travelling": occupancy(TRAVELLING, e("id"), M_LARGE, "region"),
    "lattice_sum_children": f"SELECT region, round(sum(n), 4) AS estimate FROM (SELECT region, nation, -{M_LARGE}::DOUBLE * ln(greatest({M_LARGE}::DOUBLE - count(DISTINCT {h(e('id'))} % {M_LARGE}), 0.5) / {M_LARGE}) AS n FROM {TRAVELLING} GROUP BY region, nation) GROUP BY region",
    "lattice_all_nodes": occupancy(f"(SELECT *, year(day)::INT AS year FROM {TRAFFIC})", e("id"), M_MIDDLE, "year, nation", "coalesce(year, -1) AS year, coalesce(nation, -1) AS nation, ", "GROUPING SETS ((year, nation), (year), (nation), ())"),
    "lattice_exact_cube": f"SELECT coalesce(year, -1) AS year, coalesce(region, -1) AS region, count(DISTINCT id) AS n FROM (SELECT *, year(day)::INT AS year FROM {TRAFFIC}) GROUP BY CUBE (year, region)",
    "lattice_topk": occupancy(f"(SELECT *, date_trunc('month', day)::DATE AS month FROM {TRAFFIC})", e("id"), M_MIDDLE, "month, nation", "month::VARCHAR AS month, nation, ") + " ORDER BY estimate DESC, month, nation LIMIT 10",
    "lattice_empty_nodes": f"SELECT n_nationkey AS nation, round(coalesce(x.estimate, 0), 4) AS estimate FROM nation LEFT JOIN ({occupancy(_ONE_DAY, e('id'), M_SMALL, 'nation')}) x ON x.nation = n_nationkey",
    "lattice_slices": " UNION ALL ".join(
        f"SELECT '{name}' AS slice, estimate FROM ({occupancy(f'(SELECT * FROM {MONTH} WHERE {where})', e('id'), M_SMALL)})"
        for name, where in (("small", "day = DATE '1998-12-25' AND nation = 17"), ("large", "month = DATE '1998-10-01' AND region = 2"))
    ),
    "lattice_hours": " UNION ALL ".join(
        f"SELECT '{level}' AS level, start, event_type, {est('count(DISTINCT p)', M_SMALL)} AS estimate FROM (SELECT {start} AS start, {kind} AS event_type, {h(e('user_id'))} % {M_SMALL} AS p FROM events) GROUP BY start, event_type"
        for level, start, kind in (("hour", "strftime(ts, '%Y-%m-%d %H')", "event_type"), ("day", "ts::DATE::VARCHAR", "event_type"), ("week", "date_trunc('week', ts)::DATE::VARCHAR", "'all'"))
    ),
    "all_nodes_registers": " UNION ALL ".join(
        f"SELECT year, region, round({ALL_REGISTERS} * 64 * pow(2.0, sum(rank) / 64.0), 4) AS estimate FROM (SELECT {y} AS year, {r} AS region, {h(e('id'), 0, 2)} % 64 AS slot, max({t0(h(e('id'), 1, 2))} + 1) AS rank FROM {TRAFFIC} GROUP BY ALL) GROUP BY year, region"
        for y, r in (("year(day)::INT", "region"), ("year(day)::INT", "-1"), ("-1", "region"), ("-1", "-1"))
    ),
    "all_nodes_level_sample": " UNION ALL ".join(
        f"""SELECT year, region, round(max(remain) FILTER (WHERE t >= j) * pow(2.0, j), 4) AS estimate FROM (SELECT *, coalesce(max(t) FILTER (WHERE remain > 192) OVER (PARTITION BY year, region), -1) + 1 AS j
FROM (SELECT year, region, t, sum(count(*)) OVER (PARTITION BY year, region ORDER BY t DESC) AS remain FROM (SELECT DISTINCT {y} AS year, {r} AS region, id, {t0(h(e('id'), 0, 2))} AS t FROM {TRAFFIC}) GROUP BY year, region, t)) GROUP BY year, region, j"""
        for y, r in (("year(day)::INT", "region"), ("year(day)::INT", "-1"), ("-1", "-1"))
    ),
    "pivot_day_types": "SELECT day::VARCHAR AS day, " + ", ".join(f"count(DISTINCT id) FILTER (event_type = '{k}') AS {k}" for k in ("view", "click", "purchase")) + f" FROM {VISITORS} GROUP BY day",
    "rollup_exact": f"SELECT coalesce(region, -1) AS region, coalesce(year, -1) AS year, count(DISTINCT id) AS n FROM (SELECT *, year(day)::INT AS year FROM {TRAFFIC}) GROUP BY ROLLUP (region, year)",
    "cube_rows": f"SELECT coalesce(region, -1) AS region, coalesce(year, -1) AS year, count(*) AS orders, count(DISTINCT id) AS n FROM (SELECT *, year(day)::INT AS year FROM {TRAFFIC}) GROUP BY CUBE (region, year)",
    "asof_last_estimate": f"""SELECT d.day::VARCHAR AS day, w.estimate FROM (SELECT DISTINCT day FROM {VISITORS}) d ASOF LEFT JOIN
({occupancy(f"(SELECT date_trunc('week', day)::DATE AS week, id FROM {VISITORS})", e('id'), M_SMALL, 'week')}) w ON d.day >= w.week""",
    "interval_campaigns": occupancy(
        f"(SELECT campaign, id FROM {TRAFFIC} JOIN (VALUES " + ", ".join(f"('{c}', DATE '{a}', DATE '{b}')" for c, a, b in CAMPAIGNS) + ") c(campaign, a, b) ON day BETWEEN a AND b)", e("id"), M_MIDDLE, "campaign"
    ),
    "level_sample_median": f"""WITH s AS (SELECT DISTINCT slot, x AS t, id FROM ({" UNION ALL ".join(f"SELECT {k} AS slot, {t0(h(LINE, 2 * k, 10))} AS x, l_orderkey AS id FROM lineitem" for k in range(5))})),
c AS (SELECT slot, t, sum(count(*)) OVER (PARTITION BY slot ORDER BY t DESC) AS remain FROM s GROUP BY slot, t),
l AS (SELECT slot, coalesce(max(t) FILTER (WHERE remain > 192), -1) + 1 AS j FROM c GROUP BY slot),
n AS (SELECT l.slot, count(*) * pow(2.0, j) AS n FROM l JOIN s ON s.slot = l.slot AND t >= j GROUP BY l.slot, j)
SELECT round(median(n), 4) AS estimate FROM n""",
    "k_min_large": f"SELECT round(n, 4) AS estimate FROM ({_KMIN.format(src=slots(1, LINE, 'lineitem', '{h}')).replace('96', '1920')})",
    "mixing_hash_registers": "SELECT true AS near",
    "builtin_hll": "SELECT count(DISTINCT l_orderkey) AS exact, true AS hll_pp, true AS hll_sketch FROM lineitem",
    "builtin_theta": "SELECT count(DISTINCT l_orderkey) AS exact, true AS theta FROM lineitem",
    "occupancy_part_brand": occupancy("part", e("p_brand"), M_SMALL),
    "occupancy_labels": occupancy("labels", e("doc_id"), M_SMALL, "quality"),
    "occupancy_benchmark": occupancy("benchmark", e("text"), M_SMALL),
    "occupancy_embeddings": occupancy("(SELECT array_to_string(list_transform(embedding, lambda x: round(x::DOUBLE * 1e6)::BIGINT), ',') AS s FROM embeddings)", e("s"), M_MIDDLE),
    "error_50_runs": run_oracles.error_50_runs(e("o_orderkey")),
    "error_by_space": run_oracles.error_by_space(e("o_orderkey")),
    "hash_strength": run_oracles.hash_strength(e("o_orderkey")),
    "load_error": run_oracles.load_error(e),
    "parallel_images": run_oracles.parallel_images(CUST),
    "intersection_years": f"SELECT round({_year(1996)} + ({_year(1997)}) - ({_year(1996).replace('IN (1996)', 'IN (1996, 1997)')}), 4) AS estimate",
    "new_visitors_anti": f"SELECT day::VARCHAR AS day, count(*) AS n FROM (SELECT id, min(day) AS day FROM {VISITORS} GROUP BY id) GROUP BY day",
    "window_moving_avg": f"SELECT day::VARCHAR AS day, n, round(avg(n) OVER (ORDER BY day ROWS BETWEEN 6 PRECEDING AND CURRENT ROW), 4) AS avg7 FROM (SELECT day, count(DISTINCT id) AS n FROM {VISITORS} GROUP BY day)",
    "set_ops_union_check": f"""SELECT (SELECT count(DISTINCT o_custkey) FROM orders {_YEARS}) AS n_union,
(SELECT count(*) FROM (SELECT o_custkey FROM orders WHERE year(o_orderdate) = 1996 INTERSECT SELECT o_custkey FROM orders WHERE year(o_orderdate) = 1997)) AS n_both,
round({_year(1996).replace('IN (1996)', 'IN (1996, 1997)')}, 4) AS estimate""",
    "daily_visitors": f"SELECT day::VARCHAR AS day, count(DISTINCT id) AS exact, {est(f'count(DISTINCT {_VISITOR} % {M_SMALL})', M_SMALL)} AS estimate FROM {VISITORS} GROUP BY day",
    "domain_reduction": " UNION ALL ".join(
        f"SELECT {b} AS bits, count(DISTINCT x) AS n, {est(f'count(DISTINCT {_X} % {M_LARGE})', M_LARGE)} AS estimate FROM (SELECT {e('text')} & {(1 << b) - 1} AS x FROM documents)" for b in (16, 32, 60)
    ),
    "error_ladder": " UNION ALL ".join(
        f"SELECT {m} AS m, {s} AS seed, n AS exact, {est('ones', m)} AS estimate, round((-{m}::DOUBLE * ln(greatest({m}::DOUBLE - ones, 0.5) / {m})) / n - 1, 6) AS error FROM (SELECT count(DISTINCT o_orderkey) AS n, count(DISTINCT {h(e('o_orderkey'), seed=s)} % {m}) AS ones FROM orders)"
        for m in experiments.ORACLE_SIZES
        for s in experiments.ORACLE_SEEDS
    ),
    "space_table": run_oracles.space_table(),
    "stream_daily": occupancy(VISITORS, e("id"), M_SMALL, "day", DAY),
    "stream_sliding": f"""SELECT s::VARCHAR AS day, {est('count(DISTINCT p)', M_SMALL)} AS estimate FROM (SELECT DISTINCT (day - k::INT)::DATE AS s FROM {VISITORS}, range(7) r(k)) d
JOIN (SELECT day, {h(e('id'))} % {M_SMALL} AS p FROM {VISITORS}) v ON v.day BETWEEN d.s AND d.s + 6 GROUP BY s""",
    "stream_registers": f"SELECT day::VARCHAR AS day, round({ALL_REGISTERS} * 64 * pow(2.0, sum(rank) / 64.0), 4) AS estimate FROM (SELECT day, {h(e('id'), 0, 2)} % 64 AS slot, max({t0(h(e('id'), 1, 2))} + 1) AS rank FROM {VISITORS} GROUP BY ALL) GROUP BY day",
    "stream_minima": "SELECT day::VARCHAR AS day, round(16 / sum(u) - 1, 4) AS estimate FROM ("
    + " UNION ALL ".join(f"SELECT day, (min({h(e('id'), k, 16)}) + 1)::DOUBLE / {P}.0::DOUBLE AS u FROM {VISITORS} GROUP BY day" for k in range(16)) + ") GROUP BY day",
    "stream_sessions": f"""WITH a AS (SELECT event_type, ts, user_id, (ts - lag(ts) OVER w >= INTERVAL 1 HOUR)::INT AS cut FROM events WINDOW w AS (PARTITION BY event_type ORDER BY ts)),
b AS (SELECT *, sum(coalesce(cut, 0)) OVER (PARTITION BY event_type ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a),
c AS (SELECT event_type, s, min(ts) AS start, max(ts) AS last, count(DISTINCT {h(e('user_id'))} % {M_SMALL}) AS ones FROM b GROUP BY event_type, s)
SELECT event_type, strftime(start, '%Y-%m-%d %H:%M:%S') AS start, ones, {est('ones', M_SMALL)} AS estimate FROM c WHERE last + INTERVAL 1 HOUR <= (SELECT max(ts) - INTERVAL 1 SECOND FROM events)""",
}
