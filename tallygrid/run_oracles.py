"""DuckDB SQL of the repeated runs: every method's estimate restated over plain sets, with coefficients and sizes as values.

Sizes come from the planner for the numbers of orders in the given tables; for other tables there is no row.
"""

from __future__ import annotations

from collections.abc import Callable, Iterable

from tallygrid import experiments
from tallygrid.functions.hashing import P, Linear, family
from tallygrid.operators.geometric import CORRECTION
from tallygrid.operators.multires import BEST_LOAD
from tallygrid.operators.registers import ALL_REGISTERS, SMALLER_REGISTERS
from tallygrid.plans import planning

#: Distinct orders of the small given tables.
ORDERS = (1_500, 15_000)


def trail(x: str) -> str:
    return f"(CASE WHEN {x} = 0 THEN 61 ELSE bit_count(({x} & (-{x})) - 1)::INT END)"


def values(rows: Iterable[Iterable]) -> str:
    return "(VALUES " + ", ".join("(" + ", ".join(map(str, r)) + ")" for r in rows) + ")"


def hashed(h: str, e: str) -> str:
    return f"(({h}a::HUGEINT * {e} + {h}b::HUGEINT) % {P}::HUGEINT)::BIGINT"


def coefficients(hashes: Iterable[tuple[int, Linear]]) -> str:
    return values((k, f"{h.a}::BIGINT", f"{h.b}::BIGINT") for k, h in hashes)


def measured(runs: str, by: str, label: str = "") -> str:
    """The measures of ``runs`` (SQL with columns ``by``, estimate, exact)."""
    return f"""SELECT {label or by}, round(avg(e), 6) AS bias, round(stddev_pop(e), 6) AS stderr, round(max(abs(e)), 6) AS max_error,
round(quantile_cont(abs(e), 0.5), 6) AS median_error, count(*) AS runs FROM (SELECT *, estimate / exact - 1 AS e FROM ({runs})) GROUP BY {by}"""


def occupancy(m: str, ones: str) -> str:
    return f"-({m})::DOUBLE * ln(greatest(({m})::DOUBLE - {ones}, 0.5) / ({m}))"


def _sizes() -> str:
    rows = []
    for n in ORDERS:
        for kb in planning.LADDER_KB:
            p = {m: planning.scaled_params(m, kb, n) for m in experiments.COMPARED}
            kth = experiments.at_space("kth_min", kb, n)
            rows.append((
                n, kb, p["occupancy"]["m"], p["multires"]["m"], p["multires"]["levels"], p["multires"]["m_last"], p["registers"]["slots"],
                p["geometric_averaged"]["slots"], p["geometric_copies"]["copies"], kth.slots, f"{kth.factor()!r}::DOUBLE", p["level_sample"]["kept"],
            ))
    return values(rows) + " t(n, kb, m, mr, levels, mr_last, regs, geo, copies, kth, kth_factor, kept)"


def comparison(id_sql: str) -> str:
    """WITH clauses up to ``every``: (method, kb, run, estimate) of all methods over orders."""
    seeds = range(1, experiments.RUNS + 1)
    pairs = values((s, *(f"{x}::BIGINT" for f in family(2, s) for x in (f.a, f.b))) for s in seeds)
    most = max(planning.scaled_params("geometric_copies", planning.LADDER_KB[-1], n)["copies"] for n in ORDERS)
    copies = values((s, k, f"{f.a}::BIGINT", f"{f.b}::BIGINT") for s in seeds for k, f in enumerate(family(most, s)))
    return f"""WITH ids AS MATERIALIZED (SELECT DISTINCT {id_sql} & {(1 << experiments.REDUCED_BITS) - 1} AS id FROM orders),
p AS MATERIALIZED (SELECT * FROM {_sizes()} WHERE n = (SELECT count(DISTINCT o_orderkey) FROM orders)),
f AS MATERIALIZED (SELECT * FROM {pairs} t(run, a, b, c, d)),
g AS MATERIALIZED (SELECT * FROM {copies} t(run, k, a, b)),
x AS MATERIALIZED (SELECT run, {hashed('f.', 'id')} AS h0, ((c::HUGEINT * id + d::HUGEINT) % {P}::HUGEINT)::BIGINT AS h1 FROM ids, f),
z AS MATERIALIZED (SELECT *, {trail('h0')} AS t0, {trail('h1')} AS t1 FROM x),
occ AS (SELECT kb, run, {occupancy('m', 'count(DISTINCT h0 % m)')} AS estimate FROM z, p GROUP BY kb, run, m),
reg AS (SELECT kb, run, regs, h0 % regs AS slot, max(t1) + 1 AS rank FROM z, p GROUP BY ALL),
whole_regs AS (SELECT kb, run, {ALL_REGISTERS} * regs * pow(2.0, sum(rank) / regs::DOUBLE) AS estimate FROM reg GROUP BY kb, run, regs),
ordered AS (SELECT *, row_number() OVER (PARTITION BY kb, run ORDER BY rank) + regs - count(*) OVER (PARTITION BY kb, run) AS nth, floor(0.7 * regs + 1e-9)::BIGINT AS keep FROM reg),
small AS (SELECT kb, run, {SMALLER_REGISTERS} * keep * pow(2.0, coalesce(sum(rank) FILTER (WHERE nth <= keep), 0) / keep::DOUBLE) AS estimate FROM ordered GROUP BY kb, run, keep),
bits AS (SELECT kb, run, geo, h0 % geo AS slot, bit_or(1::BIGINT << least(t1, 61)) AS w FROM z, p GROUP BY ALL),
geo_avg AS (SELECT kb, run, {CORRECTION} * geo * pow(2.0, sum(bit_count(xor(w, w + 1) >> 1)) / geo::DOUBLE) AS estimate FROM bits GROUP BY kb, run, geo),
many AS MATERIALIZED (SELECT run, k, bit_or(1::BIGINT << least({trail('h')}, 61)) AS w FROM (SELECT run, k, {hashed('g.', 'id')} AS h FROM ids, g) GROUP BY run, k),
geo_many AS (SELECT kb, run, {CORRECTION} * pow(2.0, sum(bit_count(xor(w, w + 1) >> 1)) / copies::DOUBLE) AS estimate FROM many, p WHERE k < copies GROUP BY kb, run, copies),
kth0 AS (SELECT kb, run, kth, kth_factor, h0 % kth AS slot, h1, row_number() OVER (PARTITION BY kb, run, h0 % kth ORDER BY h1) AS r FROM z, p),
kth1 AS (SELECT kb, run, kth, kth_factor, slot, count(*) AS n, (max(h1) + 1)::DOUBLE / {P}.0::DOUBLE AS u FROM kth0 WHERE r <= {planning.KTH} GROUP BY ALL),
kth_log AS (SELECT kb, run, CASE WHEN count(*) FILTER (WHERE n = {planning.KTH}) < kth THEN sum(CASE WHEN n < {planning.KTH} THEN n::DOUBLE ELSE ({planning.KTH} - 1) / u END)
  ELSE exp(-sum(ln(u)) / kth::DOUBLE) * kth_factor END AS estimate FROM kth1 GROUP BY kb, run, kth, kth_factor),
lev0 AS (SELECT run, t0, count(*) AS n FROM z GROUP BY run, t0),
lev1 AS (SELECT run, t0, sum(n) OVER (PARTITION BY run ORDER BY t0 DESC) AS remain FROM lev0),
lev2 AS (SELECT kb, run, coalesce(max(t0) FILTER (WHERE remain > kept), -1) + 1 AS level FROM lev1, p GROUP BY kb, run),
lev AS (SELECT kb, lev2.run, sum(n) * pow(2.0, level) AS estimate FROM lev2 JOIN lev0 ON lev0.run = lev2.run AND t0 >= level GROUP BY kb, lev2.run, level),
mr0 AS (SELECT kb, run, least(t0, levels - 1) AS level, CASE WHEN t0 >= levels - 1 THEN mr_last ELSE mr END AS size, h1 FROM z, p),
mr1 AS (SELECT kb, run, level, size, count(DISTINCT h1 % size) AS ones FROM mr0 GROUP BY ALL),
mr2 AS (SELECT *, {occupancy('size', 'ones')} AS n FROM mr1),
mr3 AS (SELECT *, sum(n) OVER w AS upto, max((ones >= size)::INT) OVER w AS full_above FROM mr2 WINDOW w AS (PARTITION BY kb, run ORDER BY level DESC)),
multi AS (SELECT kb, run, arg_min(upto * pow(2.0, level), {{'a': CASE WHEN full_above = 0 THEN abs(n / size - {BEST_LOAD}) ELSE 1e6 - level END, 'b': level}}) AS estimate FROM mr3 GROUP BY kb, run),
every AS (SELECT 'occupancy' AS method, * FROM occ UNION ALL SELECT 'registers', * FROM whole_regs UNION ALL SELECT 'registers_truncated', * FROM small
  UNION ALL SELECT 'geometric_averaged', * FROM geo_avg UNION ALL SELECT 'geometric_copies', * FROM geo_many UNION ALL SELECT 'kth_min', * FROM kth_log
  UNION ALL SELECT 'level_sample', * FROM lev UNION ALL SELECT 'multires', * FROM multi)"""


def error_50_runs(id_sql: str) -> str:
    runs = "SELECT method, kb AS space_kb, run, estimate, (SELECT count(*) FROM ids) AS exact FROM every"
    return f"{comparison(id_sql)} {measured(runs, 'method, space_kb')}"


def error_by_space(id_sql: str) -> str:
    return f"""{comparison(id_sql)},
m AS (SELECT method, kb AS space_kb, count(*) AS runs, max(abs(e)) AS x, quantile_cont(abs(e), 0.5) AS y FROM (SELECT *, estimate / (SELECT count(*) FROM ids) - 1 AS e FROM every) GROUP BY method, kb),
c AS (SELECT *, x / lag(x) OVER w AS dx, y / lag(y) OVER w AS dy FROM m WINDOW w AS (PARTITION BY method ORDER BY space_kb))
SELECT method, space_kb, runs, round(x, 6) AS max_error, round(y, 6) AS median_error, rank() OVER (PARTITION BY space_kb ORDER BY x)::INT AS rank_max,
rank() OVER (PARTITION BY space_kb ORDER BY y)::INT AS rank_median, round(dx, 4) AS max_change, round(dy, 4) AS median_change,
coalesce(dx > 1, false) AS max_peak, coalesce(dy > 1, false) AS median_peak FROM c"""


def hash_strength(id_sql: str) -> str:
    parts = []
    for name, e in (("scrambled", id_sql), ("dense", f"(o_orderkey & {(1 << 60) - 1})")):
        for weak in (False, True):
            f = coefficients((s, family(1, s, weak)[0]) for s in experiments.STRENGTH_SEEDS)
            parts.append(
                f"SELECT '{name}_{'weak' if weak else 'strong'}' AS method, run, {occupancy('n', f'count(DISTINCT {hashed("f.", e)} % n)')} AS estimate, n AS exact FROM orders, {f} f(run, a, b), (SELECT count(DISTINCT o_orderkey) AS n FROM orders) GROUP BY run, n"
            )
    return measured(" UNION ALL ".join(parts), "method")


def load_error(id_of: Callable[[str], str]) -> str:
    f = coefficients((s, family(1, s)[0]) for s in experiments.LOAD_SEEDS)
    parts = [
        f"""SELECT '{c}' AS ids, n, run, {occupancy('m', f'count(DISTINCT {hashed("f.", id_of(c))} % m)')} AS estimate, n AS exact FROM {t}, {f} f(run, a, b),
(SELECT count(DISTINCT {c}) AS n, greatest(1, count(DISTINCT {c}) // 4) AS m FROM {t}) WHERE {c} IS NOT NULL GROUP BY run, n, m"""
        for t, c in experiments.LOAD_IDS
    ]
    return measured(" UNION ALL ".join(parts), "ids, n")


def space_table() -> str:
    """The load of the plain bitmap is halved in on, as many times as by the planner."""
    error = "sqrt((exp(r) - r - 1) / (r * n))"
    return f"""WITH RECURSIVE p AS MATERIALIZED (SELECT n, e, ceil(pow(1.05 / e, 2)) AS slots FROM (SELECT n, {experiments.POINT_ERROR}::DOUBLE * sqrt({experiments.POINT_N}::DOUBLE / n) AS e FROM
(SELECT greatest(1, count(DISTINCT o_orderkey))::DOUBLE AS n FROM orders))),
b AS (SELECT 0 AS k, 1e-6::DOUBLE AS lo, 12.0::DOUBLE AS hi, n, e FROM p UNION ALL
  SELECT k + 1, CASE WHEN {error} - e < 0 THEN r ELSE lo END, CASE WHEN {error} - e < 0 THEN hi ELSE r END, n, e FROM (SELECT *, (lo + hi) / 2 AS r FROM b WHERE k < 200))
SELECT method, round(stderr, 8) AS stderr, bytes::DOUBLE AS bytes FROM (
SELECT 'geometric_averaged' AS method, e AS stderr, 128 * ceil(pow(0.78 / e, 2)) / 8 AS bytes FROM p UNION ALL
SELECT 'registers_truncated_4bit', e, slots / 2 FROM p UNION ALL
SELECT 'registers_truncated_derived', e, greatest(1, ceil(log2(ceil(log2(n / slots) + 3)))) * slots / 8 FROM p UNION ALL
SELECT 'occupancy_at_register_space', {error}, slots / 2 FROM (SELECT *, n / (4 * slots) AS r FROM p) UNION ALL
SELECT 'occupancy', e, floor(ceil(n / ((lo + hi) / 2)) / 8) FROM b WHERE k = 200)"""


def parallel_images(id_sql: str) -> str:
    seeds = range(1, experiments.RUNS + 1)
    parts = []
    for r in experiments.IMAGES:
        f = values((s, k, f"{h.a}::BIGINT", f"{h.b}::BIGINT") for s in seeds for k, h in enumerate(family(r, s)))
        one = f"SELECT run, k, m, {occupancy('m', f'count(DISTINCT {hashed("f.", "id")} % m)')} AS n FROM ids, {f} f(run, k, a, b), (SELECT greatest(1, count(DISTINCT o_custkey) // {r}) AS m FROM orders) GROUP BY run, k, m"
        parts.append(f"SELECT {r} AS images, run, sum(n) / {r}.0 AS estimate, (SELECT count(DISTINCT o_custkey) FROM orders) AS exact FROM ({one}) GROUP BY run")
    return f"WITH ids AS MATERIALIZED (SELECT DISTINCT {id_sql} & {(1 << experiments.REDUCED_BITS) - 1} AS id FROM orders) {measured(' UNION ALL '.join(parts), 'images')}"
