"""The SQL counterpart of every registered query that SQL can express, by name."""

from __future__ import annotations

from . import blocks as K
from .blocks import CELLS, CLEAN, DAY_US, PLAIN, S1, S1M, S2, S4, S6, S6M, S11, S13, S14, gaussian, measures, noisy, rounded, statement, uniform

HOUR_US, SECOND_US, MONTH_US = "3600e6", "1e6", "2592000e6"
TABLES = ["region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations"]


def _rows(digits: int = 2, source: str = "done", order: str = "") -> str:
    return f"SELECT sid AS series_id, us AS t_us, {rounded('x[1]', 4)} AS x, {rounded('clean[1]', digits)} AS x_clean, dirty AS is_dirty FROM {source} {order}"


def _dims(source: str = "done") -> str:
    return f"SELECT sid AS series_id, us AS t_us, (unnest(range(0, len(x))))::INTEGER AS dim, {rounded('unnest(clean)', 3)} AS x_clean, dirty AS is_dirty FROM {source}"


def _daily(select: str, *more: str, k: int | None = 5, alpha: float = 0.01, beta: float = 0.1, soft: bool = True, rate: float = 0.2) -> str:
    """The offline method on the noisy daily series."""
    return statement(S1M, noisy(rate), K.robust(DAY_US), K.path(DAY_US, k, alpha, beta, soft), CLEAN, *more, select=select)


def _monthly(select: str, k: int | None = 5, soft: bool = True, clean: bool = True) -> str:
    return statement(S2, PLAIN, K.fixed(-5000000, 5000000), K.path(MONTH_US, k, soft=soft), *([CLEAN] if clean else []), select=select)


_LIVE = (S1M, noisy(), K.robust(DAY_US), K.online(DAY_US))
#: Score by measures of a sweep's rows.
_SWEEP = f"{measures(2, ('rmse', 'mae'))}, {measures(5, ('rra',))}"


def _sweep(key: str, runs: dict[str, dict]) -> str:
    """One statement a run, glued together."""
    parts = [f"SELECT * FROM ({_daily(f'SELECT {chr(39)}{name}{chr(39)} AS {key}, {_SWEEP} FROM cells', CELLS.format(rows='done'), **how)})" for name, how in runs.items()]
    return "\nUNION ALL\n".join(parts)


_SCALED = (
    S6M
    + ","
    + K.moments("raw", "zm")
    + """,
z AS (SELECT r.sid, r.us, list_transform(range(1, len(r.x) + 1), lambda d: CASE WHEN zm.sd[d] > 0 THEN r.x[d] / zm.sd[d] ELSE r.x[d] END) AS x FROM raw r JOIN zm USING (sid))"""
)

_OWN_LAG = """
lagged AS (SELECT sid, us, x, lag(x) OVER (PARTITION BY sid ORDER BY us) AS px FROM {rows}),
fit AS (SELECT d, regr_slope(y, p) AS coef, regr_intercept(y, p) AS bias FROM
  (SELECT unnest(range(1, len(x) + 1)) AS d, unnest(x) AS y, unnest(px) AS p FROM lagged WHERE px IS NOT NULL) GROUP BY d),
model AS (SELECT list(coef ORDER BY d) AS coef, list(bias ORDER BY d) AS bias FROM fit)"""

_P_TABLE = f"""
p AS (SELECT n_nationkey % 5 AS source, (n_nationkey // 5)::INTEGER AS target, round(power({uniform("'p'", "n_nationkey")}, 4), 8) AS p FROM nation),
ranked AS (SELECT *, row_number() OVER (ORDER BY p, source, target) AS r, count(*) OVER () AS m FROM p),
q AS MATERIALIZED (SELECT source, target, p, least(min(p * m / r) OVER (ORDER BY r DESC), 1.0) AS q FROM ranked)"""

_RESULTS = f"""
results AS (SELECT 'w' || (n_nationkey % 5) AS workload, 'm' || (n_nationkey // 5) AS method, round(1 + {uniform("'rmse'", "(n_nationkey % 5)", "(n_nationkey // 5)")}, 6) AS rmse FROM nation)"""

_MARKS = """
marks AS (SELECT DISTINCT event_type, date_trunc('hour', ts)::TIMESTAMP + INTERVAL 30 MINUTE AS mark FROM events)"""

_FLAGS = (S1M, noisy(), K.robust(DAY_US), K.path(DAY_US), CLEAN, K.online(DAY_US))

_SCORED = (_SCALED, _OWN_LAG.format(rows="z"), K.moments("z"))
_CAUSAL = "exp(-list_sum(list_transform(range(1, len(x) + 1), lambda d: power(x[d] - (coef[d] * px[d] + bias[d]), 2))))"

ORACLE = {
    "scan_counts": " UNION ALL ".join(f"SELECT '{n}' AS name, count(*) AS n FROM {n}" for n in TABLES),
    "moments_global": f"WITH {S6}, c AS (SELECT us, (unnest(range(0, 4)))::INTEGER AS dim, unnest(x) AS v FROM s6) SELECT dim, {rounded('avg(v)', 4)} AS mu, {rounded('stddev_pop(v)', 4)} AS sd, count(*) AS n FROM c GROUP BY dim",
    "moments_local": f"WITH {S1M} SELECT us AS t_us, {rounded('avg(x[1]) OVER w', 6)} AS mu, {rounded('stddev_pop(x[1]) OVER w', 3)} AS sd FROM raw WINDOW w AS (ORDER BY us ROWS BETWEEN CURRENT ROW AND 9 FOLLOWING)",
    "soft_score": statement(S1M, K.moments("raw"), select=f"SELECT us AS t_us, {rounded(K.score(0.01), 8)} AS score FROM raw JOIN m USING (sid)"),
    "soft_score_signed": statement(S1M, K.moments("raw"), select=f"SELECT us AS t_us, {rounded('exp(-1.0 * (x[1] - mu[1]) / sd[1])', 8)} AS score FROM raw JOIN m USING (sid)"),
    "decay_weight": f"WITH {S1}, g AS (SELECT us, (us - lag(us) OVER (ORDER BY us)) / 86400e6 AS gap FROM s1) SELECT us AS t_us, {rounded('exp(-0.1 * gap)', 10)} AS w FROM g WHERE gap IS NOT NULL",
    "speed_adjacent": f"""WITH {S1M}, g AS (SELECT us, (x[1] - (lag(x) OVER (ORDER BY us))[1]) / ((us - lag(us) OVER (ORDER BY us)) / 86400e6) AS sp FROM raw)
SELECT us AS t_us, {rounded("sp", 6)} AS speed, abs(sp) <= 20000 AS ok FROM g WHERE sp IS NOT NULL""",
    "hard_violations": """WITH g AS (SELECT user_id, (value - lag(value) OVER w) / ((epoch_us(ts) - lag(epoch_us(ts)) OVER w) / 1e6) AS sp FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts))
SELECT 'user-' || user_id AS series_id, count(*) FILTER (abs(sp) > 0.01 + 1e-12) AS violations FROM g WHERE sp IS NOT NULL GROUP BY 1""",
    "dag_edges": statement(
        S2, PLAIN, K.moments("rows"), "r AS (SELECT (row_number() OVER (ORDER BY us))::INTEGER AS i, us, x, " + K.score(0.01) + " AS score FROM rows JOIN m USING (sid))",
        select=f"""SELECT a.i AS j, b.i AS i, {rounded("(b.us - a.us) / 2592000e6", 6)} AS gap, {rounded("b.score * exp(-0.1 * (b.us - a.us) / 2592000e6)", 8)} AS weight
FROM r a JOIN r b ON a.i < b.i WHERE abs((b.x[1] - a.x[1]) / ((b.us - a.us) / 2592000e6)) <= 5000000""",
    ),
    "preds_k": f"""WITH {S1M}, r AS (SELECT (row_number() OVER (ORDER BY us))::INTEGER AS i, us, x[1] AS v FROM raw),
e AS (SELECT b.i AS i, a.i AS j, (row_number() OVER (PARTITION BY b.i ORDER BY a.i DESC))::INTEGER AS nth FROM r a JOIN r b ON a.i < b.i AND a.i >= b.i - 40
  WHERE abs((b.v - a.v) / ((b.us - a.us) / 86400e6)) <= 20000 + 1e-12) SELECT i, nth, j FROM e WHERE nth <= 3""",
    "bounds_estimate": f"""WITH g AS (SELECT user_id, (value - lag(value) OVER w) / ((epoch_us(ts) - lag(epoch_us(ts)) OVER w) / 1e6) AS sp FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts))
SELECT 'user-' || user_id AS series_id, {rounded("quantile_cont(sp, 0.05)", 8)} AS vmin, {rounded("quantile_cont(sp, 0.95)", 8)} AS vmax FROM g WHERE sp IS NOT NULL GROUP BY 1""",
    "bounds_robust": statement(S4, noisy(), K.robust(HOUR_US), select=f"SELECT sid AS series_id, {rounded('lo', 6)} AS lo, {rounded('hi', 6)} AS hi FROM b"),
    "box_bounds": f"""WITH {S1M}, s AS (SELECT us, x[1] AS v FROM raw),
g AS (SELECT us, lag(v) OVER w AS p, lead(v) OVER w AS n, (us - lag(us) OVER w) / 86400e6 AS a, (lead(us) OVER w - us) / 86400e6 AS b FROM s WINDOW w AS (ORDER BY us))
SELECT us AS t_us, {rounded("greatest(p - 20000 * a, n - 20000 * b)", 3)} AS lo, {rounded("least(p + 20000 * a, n + 20000 * b)", 3)} AS hi FROM g WHERE p IS NOT NULL AND n IS NOT NULL""",
    "surrogate_keys": statement(
        S6M, """
g AS (SELECT sid, us, x, row_number() OVER (ORDER BY us) - 1 AS i FROM raw),
h AS (SELECT *, i // 64 AS block, list_max(x) + 1000.0 * (us / 86400e6) AS a, list_min(x) - 1000.0 * (us / 86400e6) AS b FROM g),
hc AS (SELECT block, unnest(range(1, len(x) + 1)) AS d, unnest(x) AS v FROM h),
hd AS (SELECT block, d, avg(v) AS mu, stddev_pop(v) AS sd FROM hc GROUP BY 1, 2),
hm AS (SELECT block, list(mu ORDER BY d) AS mu, list(sd ORDER BY d) AS sd FROM hd GROUP BY 1),
hg AS (SELECT *, (us / 86400e6) - min(us / 86400e6) OVER (PARTITION BY block) AS gap FROM h JOIN hm USING (block))""",
        select=f"SELECT block, i::INTEGER AS i, {rounded('a', 2)} AS a, {rounded('b', 2)} AS b, (dense_rank() OVER (PARTITION BY block ORDER BY b DESC))::INTEGER AS b_rank, {rounded(K.score(0.01) + ' * exp(-0.1 * gap)', 5)} AS c FROM hg",
    ),
    "interpolate_repair": f"""WITH {S1M}, k AS (SELECT us, x[1] AS v, {uniform("'7'", "us")} >= 0.3 AS keep FROM raw),
f AS (SELECT us, v, keep, last_value(CASE WHEN keep THEN us END IGNORE NULLS) OVER b AS pu, last_value(CASE WHEN keep THEN v END IGNORE NULLS) OVER b AS pv,
    first_value(CASE WHEN keep THEN us END IGNORE NULLS) OVER a AS nu, first_value(CASE WHEN keep THEN v END IGNORE NULLS) OVER a AS nv
  FROM k WINDOW b AS (ORDER BY us ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), a AS (ORDER BY us ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))
SELECT us AS t_us, {rounded("CASE WHEN keep THEN v WHEN pu IS NULL THEN nv WHEN nu IS NULL THEN pv ELSE pv + (us - pu) / (nu - pu)::DOUBLE * (nv - pv) END", 0)} AS x_clean FROM f""",
    # ---- noise
    "noise_point": statement(S1M, noisy(), select=f"SELECT us AS t_us, truth[1] AS x_true, {rounded('x[1]', 4)} AS x, injected FROM rows"),
    "noise_segment": statement(
        S1M, K.moments("raw"), "g AS (SELECT sid, us, x[1] AS v, (row_number() OVER (PARTITION BY sid ORDER BY us) - 1) // 10 AS block FROM raw)",
        f"h AS (SELECT g.*, {uniform(chr(39) + '42' + chr(39), 'sid', 'block', chr(39) + 'block' + chr(39))} < 0.2 AS injected, v + 0.3 * abs(mu[1]) * {gaussian(chr(39) + '42' + chr(39), 'sid', 'us', '0')} AS z FROM g JOIN m USING (sid))",
        select=f"SELECT us AS t_us, injected, {rounded('CASE WHEN injected THEN round(z, 4) ELSE v END', 3)} AS x FROM h",
    ),
    "noise_dims": statement(
        S6M, K.moments("raw"), "g AS (SELECT sid, us, (unnest(range(0, 4)))::INTEGER AS dim, unnest(x) AS v, unnest(mu) AS mu FROM raw JOIN m USING (sid))",
        f"h AS (SELECT *, {uniform(chr(39) + '42' + chr(39), 'sid', 'us', chr(39) + 'row' + chr(39))} < 0.2 AS injected, {uniform(chr(39) + '42' + chr(39), 'sid', 'us', 'dim', chr(39) + 'dim' + chr(39))} < 0.5 AS part, v + 0.3 * abs(mu) * {gaussian(chr(39) + '42' + chr(39), 'sid', 'us', 'dim')} AS z FROM g)",
        select=f"SELECT us AS t_us, injected, dim, {rounded('CASE WHEN injected AND part THEN round(z, 4) ELSE v END', 3)} AS x FROM h",
    ),
    "noise_rates": "\nUNION ALL\n".join(f"SELECT * FROM ({statement(S1M, noisy(r), select=f'SELECT count(*) FILTER (injected) AS n, {r}::DOUBLE AS rate FROM rows')})" for r in (0.05, 0.1, 0.2, 0.3)),
    "noise_spikes": f"""WITH h AS (SELECT 'hourly' AS sid, epoch_us(date_trunc('hour', ts)::TIMESTAMP) AS us, round(avg(value), 6) AS v FROM events GROUP BY 2),
hm AS (SELECT stddev_pop(v) AS sd FROM h), sizes(size, seed) AS (VALUES (6.0::DOUBLE, '42'), (1.0, '43')),
z AS (SELECT size, us, {uniform("seed", "sid", "us", "'row'")} < 0.05 AS injected, v, CASE WHEN {uniform("seed", "sid", "us", "'sign'")} < 0.5 THEN -1.0 ELSE 1.0 END * size * sd AS jump FROM h, hm, sizes)
SELECT size, us AS t_us, injected, {rounded("CASE WHEN injected THEN v + jump ELSE v END", 5)} AS x FROM z""",
    # ---- path methods
    "path_dp_trace": _monthly(f"SELECT r.i, {rounded('r.score', 8)} AS score, {rounded('o.dp', 6)} AS dp, o.prev AS prev FROM o JOIN r USING (sid, i)", clean=False),
    "clean_batch_daily": _daily(_rows()),
    "clean_batch_monthly": _monthly(_rows(0)),
    "clean_hard_monthly": _monthly(_rows(0), soft=False),
    "clean_batch_unpruned": _monthly(_rows(0), k=None),
    "clean_batch_users": statement(S4, noisy(), K.robust(HOUR_US), K.path(HOUR_US), CLEAN, select=_rows()),
    "clean_batch_md": statement(S6M, noisy(), K.robust(DAY_US, True), K.path(DAY_US, norm=True), CLEAN, select=_dims()),
    "clean_hard_only": _daily(_rows(), soft=False),
    "clean_monotone": statement(S11, noisy(0.05), K.fixed(0, "'inf'"), K.path(HOUR_US), CLEAN, select=_rows()),
    "monotone_rra": statement(S11, noisy(0.05), K.fixed(0, "'inf'"), K.path(HOUR_US), CLEAN, CELLS.format(rows="done"), select=f"SELECT series_id, {measures(5, ('rra',))}, {measures(3, ('rmse',))} FROM cells GROUP BY 1"),
    "clean_planned": _daily(_rows()),
    "path_exact_tiny": statement(S14, PLAIN, K.fixed(-300, 300), K.path(SECOND_US, None), CLEAN, select=_rows()),
    "ilp_model": statement(
        S2, PLAIN, K.fixed(-5000000, 5000000), K.path(MONTH_US, None),
        select=f"SELECT 'node' AS kind, count(*) AS variables, 0.0::DOUBLE AS objective FROM r UNION ALL SELECT 'root', count(*), {rounded('sum(score)', 4)} FROM r UNION ALL SELECT 'edge', count(*), {rounded('sum(w)', 4)} FROM e",
    ),
    "ilp_constraints": statement(
        S2, PLAIN, K.fixed(-5000000, 5000000), K.path(MONTH_US, None),
        select="""SELECT 'root' AS condition, NULL::INTEGER AS row, '=' AS sense, 1.0::DOUBLE AS rhs, count(*) AS terms, count(*)::DOUBLE AS total FROM r
UNION ALL SELECT 'inflow', r.i, '=', 0.0, 2 + count(e.j), count(e.j)::DOUBLE FROM r LEFT JOIN e ON e.i = r.i GROUP BY r.i
UNION ALL SELECT 'outflow', r.i, '<=', 0.0, 1 + count(e.j), count(e.j) - 1.0 FROM r LEFT JOIN e ON e.j = r.i GROUP BY r.i""",
    ),
    "stream_anchor": statement(*_LIVE, select="SELECT q.us AS t_us, n.us AS anchor_us FROM q LEFT JOIN anchor USING (sid, i) LEFT JOIN q n ON n.sid = q.sid AND n.i = anchor.a"),
    "clean_stream_replay": statement(*_LIVE, select=_rows(source="live")),
    "clean_stream_users": statement(S4, noisy(), K.robust(HOUR_US), K.online(HOUR_US), select=_rows(source="live")),
    # ---- causal parts
    "train_slice": f"WITH {S6} SELECT us AS t_us FROM (SELECT us, row_number() OVER (ORDER BY us) AS i, count(*) OVER () AS n FROM s6) WHERE i <= greatest(ceil(0.01 * n), 50)",
    "lag_matrix": f"""WITH {S6M}, l AS (SELECT us, x, lag(x, 1) OVER (ORDER BY us) AS a, lag(x, 2) OVER (ORDER BY us) AS b FROM raw)
SELECT us AS t_us, (unnest(range(0, 12)))::INTEGER AS k, {rounded("unnest(list_concat(list_concat(x, a), b))", 6)} AS v FROM l WHERE b IS NOT NULL""",
    "lag_covariance": f"""WITH {_SCALED}, l AS (SELECT us, x, lag(x, 1) OVER (ORDER BY us) AS a, lag(x, 2) OVER (ORDER BY us) AS b FROM z),
f AS (SELECT list_concat(list_concat(x, a), b) AS f FROM l WHERE b IS NOT NULL), g AS (SELECT f, (unnest(range(0, 12)))::INTEGER AS a FROM f), h AS (SELECT f, a, (unnest(range(0, 12)))::INTEGER AS b FROM g)
SELECT a, b, {rounded("covar_pop(f[a + 1], f[b + 1])", 4)} AS cov FROM h GROUP BY a, b""",
    "bh_qvalues": f"WITH {_P_TABLE} SELECT source, target, p, {rounded('q', 6)} AS q FROM q",
    "parent_sets": f"WITH {_P_TABLE} SELECT target, string_agg(DISTINCT source::VARCHAR, ',' ORDER BY source::VARCHAR) AS parents FROM q WHERE q < 0.2 GROUP BY target",
    "ols_lag1": f"WITH {S6M}, {_OWN_LAG.format(rows='raw')} SELECT (d - 1)::INTEGER AS target, round(coef, 4) AS coef, {rounded('bias', 0)} AS bias FROM fit",
    "causal_forecast": f"""WITH {S6M}, {_OWN_LAG.format(rows="raw")}
SELECT us AS t_us, (unnest(range(0, 4)))::INTEGER AS dim, {rounded("unnest(list_transform(range(1, 5), lambda d: coef[d] * px[d] + bias[d]))", 1)} AS v FROM lagged, model WHERE px IS NOT NULL""",
    "causal_score": statement(*_SCORED, select=f"SELECT us AS t_us, {rounded(_CAUSAL, 4)} AS score FROM lagged, model WHERE px IS NOT NULL"),
    "fused_score": statement(*_SCORED, select=f"SELECT us AS t_us, {rounded(f'0.25 * {K.score(0.01)} + 0.75 * {_CAUSAL}', 4)} AS score FROM lagged JOIN m USING (sid), model WHERE px IS NOT NULL"),
    "transfer_entropy": f"""WITH {S6M}, c AS (SELECT us, (unnest(range(0, 4)))::INTEGER AS dim, unnest(x) AS v FROM raw),
q AS MATERIALIZED (SELECT us, dim, ntile(4) OVER (PARTITION BY dim ORDER BY v, us) AS b FROM c), t AS (SELECT us, dim AS target, b AS own, lead(b) OVER (PARTITION BY dim ORDER BY us) AS nxt FROM q),
j AS (SELECT s.dim AS source, t.target, t.nxt, t.own, s.b AS src, count(*) AS n FROM t JOIN q s ON s.us = t.us AND s.dim <> t.target WHERE t.nxt IS NOT NULL GROUP BY ALL),
w AS (SELECT source, target, n, sum(n) OVER (PARTITION BY source, target) AS a, sum(n) OVER (PARTITION BY source, target, own, src) AS os,
  sum(n) OVER (PARTITION BY source, target, nxt, own) AS no, sum(n) OVER (PARTITION BY source, target, own) AS o FROM j)
SELECT source, target, {rounded("sum(n / a * log2(n * o / (os * no)))", 6)} AS te FROM w GROUP BY 1, 2""",
    # ---- measures
    "metrics_point": _daily(f"SELECT {measures(2, ('rmse', 'mae'))}, {measures(5, ('rra',))}, {measures(1, ('repair_l2',))}, {measures(0, ('repair_l1',))}, count(*) FILTER (clean <> dirty) AS changed, count(*) AS cells FROM cells", CELLS.format(rows="done")),
    "metrics_detect": _daily(
        f"SELECT tp, fp, fn, {rounded('tp / (tp + fp)', 6)} AS precision, {rounded('tp / (tp + fn)', 6)} AS recall, {rounded('2 * tp / (2 * tp + fp + fn)', 6)} AS f1 FROM c",
        "c AS (SELECT count(*) FILTER (dirty AND injected) AS tp, count(*) FILTER (dirty AND NOT injected) AS fp, count(*) FILTER (NOT dirty AND injected) AS fn FROM done)",
    ),
    "metrics_rollup": statement(
        S4, noisy(), K.robust(HOUR_US), K.path(HOUR_US), CLEAN, CELLS.format(rows="done"),
        select=f"SELECT series_id, dim, {measures(2, ('rmse', 'mae'))}, {measures(5, ('rra',))}, {measures(1, ('repair_l2',))}, {measures(0, ('repair_l1',))}, count(*) FILTER (clean <> dirty) AS changed, count(*) AS cells FROM cells GROUP BY ROLLUP (series_id, dim)",
    ),
    "metrics_cube": statement(
        S6M, noisy(), K.robust(DAY_US, True), K.path(DAY_US, norm=True), CLEAN, CELLS.format(rows="done"),
        select=f"SELECT series_id, dim, {measures(5, ('rra',))}, count(*) FILTER (clean <> dirty) AS changed, count(*) AS cells FROM cells GROUP BY CUBE (series_id, dim)",
    ),
    "violations_after": _daily(
        "SELECT sid AS series_id, count(*) FILTER (dv < lo - 1e-6 OR dv > hi + 1e-6) AS dirty, count(*) FILTER (cv < lo - 1e-6 OR cv > hi + 1e-6) AS clean FROM g WHERE dv IS NOT NULL GROUP BY sid",
        f"g AS (SELECT done.sid, lo, hi, (x[1] - (lag(x) OVER w)[1]) / ((us - lag(us) OVER w) / {DAY_US}) AS dv, (clean[1] - (lag(clean) OVER w)[1]) / ((us - lag(us) OVER w) / {DAY_US}) AS cv FROM done JOIN b USING (sid) WINDOW w AS (PARTITION BY done.sid ORDER BY us))",
    ),
    "path_weight": _daily(f"SELECT sid AS series_id, n, kept, {rounded('weight', 5)} AS weight FROM pw", K.weight("done", 0.01, 0.1, DAY_US, "pw")),
    "regret": statement(
        *_FLAGS, K.weight("done", 0.01, 0.1, DAY_US, "off_"), K.weight("live", 0.01, 0.1, DAY_US, "on_"),
        select=f'SELECT a.sid AS series_id, a.n, {rounded("a.weight", 4)} AS "off", {rounded("c.weight", 4)} AS "on", {rounded("a.weight - c.weight", 4)} AS regret, {rounded("a.n * exp(-0.1 * 11)", 4)} AS bound FROM off_ a JOIN on_ c USING (sid)',
    ),
    "gain_second": f"WITH {_RESULTS}, o AS (SELECT workload, min(rmse) AS second FROM results WHERE method <> 'm0' GROUP BY 1) SELECT workload, rmse AS ours, second, {rounded('1 - rmse / second', 6)} AS gain FROM results JOIN o USING (workload) WHERE method = 'm0'",
    "sweep_spread": f"WITH {_RESULTS} SELECT method, {rounded('(max(rmse) - min(rmse)) / min(rmse)', 6)} AS spread FROM results GROUP BY 1",
    "dtw_tiny": statement(
        S2, noisy(), "l AS (SELECT sid, list(x[1] ORDER BY us) AS a, list(truth[1] ORDER BY us) AS b FROM rows GROUP BY sid)",
        """
w(i, line) AS (SELECT 0::BIGINT, list_prepend(0.0::DOUBLE, list_transform(b, lambda v: 'inf'::DOUBLE)) FROM l UNION ALL
  SELECT i + 1, list_reduce(list_transform(range(1, len(b) + 1), lambda j: [j::DOUBLE]),
    lambda acc, j: list_append(acc, abs(a[i + 1] - b[j[1]::BIGINT]) + least(acc[len(acc)], line[j[1]::BIGINT], line[j[1]::BIGINT + 1])), ['inf'::DOUBLE])
  FROM w, l WHERE i < len(a))""",
        select=f"SELECT sid AS series_id, 0 AS dim, {rounded('line[len(line)]', 2)} AS raw FROM w, l WHERE i = len(a)",
    ),
    # ---- baselines
    "b_ewma": f"""WITH RECURSIVE h AS (SELECT epoch_us(date_trunc('hour', ts)::TIMESTAMP) AS us, round(avg(value), 6) AS v FROM events GROUP BY 1),
q AS MATERIALIZED (SELECT row_number() OVER (ORDER BY us) AS i, us, v FROM h),
c(i, us, v, y) AS (SELECT i, us, v, v FROM q WHERE i = 1 UNION ALL SELECT q.i, q.us, q.v, 0.3 * q.v + (1 - 0.3) * c.y FROM c JOIN q ON q.i = c.i + 1)
SELECT 'hourly' AS series_id, us AS t_us, {rounded("v", 4)} AS x, {rounded("y", 4)} AS x_clean, y <> v AS is_dirty FROM c""",
    "b_speed_window": statement(
        S1M, noisy(), K.robust(DAY_US), "q AS MATERIALIZED (SELECT sid, row_number() OVER (PARTITION BY sid ORDER BY us) AS i, us, x[1] AS v FROM rows)",
        f"""
ahead AS (SELECT a.sid, a.i, list(n.v - lo * ((n.us - a.us) / {DAY_US})) AS p, list(n.v - hi * ((n.us - a.us) / {DAY_US})) AS p2 FROM q a JOIN b USING (sid) JOIN q n ON n.sid = a.sid AND n.i > a.i AND n.i < a.i + 10 GROUP BY 1, 2),
mid AS MATERIALIZED (SELECT q.*, lo, hi, list_aggregate(list_concat([v], list_concat(coalesce(p, []), coalesce(p2, []))), 'median') AS mid FROM q JOIN b USING (sid) LEFT JOIN ahead USING (sid, i)),
c(sid, i, us, v, y) AS (SELECT sid, i, us, v, v FROM mid WHERE i = 1 UNION ALL
  SELECT m.sid, m.i, m.us, m.v, least(c.y + m.hi * ((m.us - c.us) / {DAY_US}), greatest(c.y + m.lo * ((m.us - c.us) / {DAY_US}),
    CASE WHEN m.v >= c.y + m.lo * ((m.us - c.us) / {DAY_US}) AND m.v <= c.y + m.hi * ((m.us - c.us) / {DAY_US}) THEN m.v ELSE m.mid END)) FROM c JOIN mid m ON m.sid = c.sid AND m.i = c.i + 1)""",
        select=f"SELECT sid AS series_id, us AS t_us, {rounded('v', 4)} AS x, {rounded('y', 2)} AS x_clean, y <> v AS is_dirty FROM c",
    ),
    "b_kalman": statement(
        S1M, noisy(), "q AS MATERIALIZED (SELECT sid, row_number() OVER (PARTITION BY sid ORDER BY us) AS i, us, x[1] AS v FROM rows)",
        "dv AS (SELECT greatest(var_pop(d), 1e-12) AS s FROM (SELECT v - lag(v) OVER (ORDER BY us) AS d FROM q))",
        """
c(sid, i, us, v, y, p) AS (SELECT sid, i, us, v, v, s FROM q, dv WHERE i = 1 UNION ALL
  SELECT q.sid, q.i, q.us, q.v, c.y + (c.p + 0.05 * s) / (c.p + 0.05 * s + s) * (q.v - c.y), (1 - (c.p + 0.05 * s) / (c.p + 0.05 * s + s)) * (c.p + 0.05 * s) FROM c JOIN q ON q.i = c.i + 1, dv)""",
        select=f"SELECT sid AS series_id, us AS t_us, {rounded('v', 4)} AS x, {rounded('y', 2)} AS x_clean, y <> v AS is_dirty FROM c",
    ),
    "b_autoregress": statement(
        S1M, noisy(), "l AS (SELECT sid, us, x[1] AS v, lag(x[1]) OVER (ORDER BY us) AS p FROM rows)", "f AS (SELECT regr_slope(v, p) AS a, regr_intercept(v, p) AS c FROM l)",
        "g AS (SELECT l.*, a * p + c AS fit FROM l, f)", "s AS (SELECT greatest(stddev_pop(v - fit), 1e-12) AS s FROM g WHERE p IS NOT NULL)",
        select=f"SELECT sid AS series_id, us AS t_us, {rounded('v', 4)} AS x, {rounded('CASE WHEN abs(v - fit) > 3 * s THEN fit ELSE v END', 2)} AS x_clean, coalesce(abs(v - fit) > 3 * s, false) AS is_dirty FROM g, s",
    ),
    "moving_average": f"WITH {S1M} SELECT us AS t_us, {rounded('avg(x[1]) OVER (ORDER BY us ROWS BETWEEN 9 PRECEDING AND CURRENT ROW)', 6)} AS x_clean FROM raw",
    "transition_matrix": f"""WITH {S1M}, q AS MATERIALIZED (SELECT us, ntile(8) OVER (ORDER BY x[1], us) AS a FROM raw), l AS (SELECT a::INTEGER AS a, (lead(a) OVER (ORDER BY us))::INTEGER AS b FROM q),
g AS (SELECT a, b, count(*) AS n FROM l WHERE b IS NOT NULL GROUP BY 1, 2) SELECT a, b, n, {rounded("n / sum(n) OVER (PARTITION BY a)", 8)} AS p FROM g""",
    "row_residual": f"WITH {S6M}, f AS (SELECT regr_slope(x[2], x[1]) AS a, regr_intercept(x[2], x[1]) AS b FROM raw) SELECT us AS t_us, {rounded('x[2] - a * x[1] - b', 2)} AS residual FROM raw, f",
    "speed_change_hist": statement(
        S1M, noisy(), f"v AS (SELECT us, (x[1] - (lag(x) OVER w)[1]) / ((us - lag(us) OVER w) / {DAY_US}) AS v FROM rows WINDOW w AS (ORDER BY us))",
        "u AS (SELECT v - lag(v) OVER (ORDER BY us) AS u FROM v)",
        select="SELECT CASE WHEN u < -500000 THEN 0 WHEN u >= 500000 THEN 21 ELSE floor((u + 500000) / 50000)::BIGINT + 1 END AS bucket, count(*) AS n FROM u WHERE u IS NOT NULL GROUP BY 1",
    ),
    "accel_violations": statement(
        S1M, noisy(), f"v AS (SELECT sid, us, (us - lag(us) OVER w) / {DAY_US} AS dt, (x[1] - (lag(x) OVER w)[1]) / ((us - lag(us) OVER w) / {DAY_US}) AS v FROM rows WINDOW w AS (ORDER BY us))",
        "a AS (SELECT sid, (v - lag(v) OVER (ORDER BY us)) / dt AS a FROM v)", select="SELECT sid AS series_id, count(*) FILTER (abs(a) > 30000) AS violations FROM a GROUP BY 1",
    ),
    "correlations": f"""WITH {S6M}, a AS (SELECT x, (unnest(range(0, 4)))::INTEGER AS i FROM raw), b AS (SELECT x, i, (unnest(range(0, 4)))::INTEGER AS j FROM a)
SELECT i, j, {rounded("corr(x[i + 1], x[j + 1])", 5)} AS r FROM b WHERE i <> j GROUP BY i, j""",
    # ---- workloads
    "ablation": _sweep("soft", {"True": {}, "False": {"soft": False}}),
    "sweep_rate": _sweep("rate", {str(r): {"rate": r} for r in (0.05, 0.1, 0.2, 0.3, 0.5, 0.8)}),
    "natural_noise": statement(S13, PLAIN, K.robust(SECOND_US), K.path(SECOND_US), CLEAN, select="SELECT sid AS series_id, count(*) AS n, count(*) FILTER (dirty) AS changed FROM done GROUP BY 1"),
    # ---- operators around the methods
    "event_xy": "SELECT epoch_us(ts) AS t_us, value, (props->>'k')::DOUBLE AS k FROM events",
    "hourly_tumbling": f"SELECT epoch_us(date_trunc('hour', ts)::TIMESTAMP) AS t_us, event_type, count(*) AS n, {rounded('avg(value)', 6)} AS v FROM events GROUP BY 1, 2",
    "hourly_sliding": """WITH w AS (SELECT date_trunc('hour', ts)::TIMESTAMP - s * INTERVAL 1 HOUR AS h, event_type, value FROM events, (VALUES (0), (1)) v(s))
SELECT epoch_us(h) AS t_us, event_type, count(*) AS n, max(value) AS top FROM w GROUP BY 1, 2""",
    "daily_users": "SELECT strftime(ts, '%Y-%m-%d') AS d, count(DISTINCT user_id) AS users FROM events GROUP BY 1",
    "session_split": """WITH g AS (SELECT user_id, ts, event_id, coalesce((epoch_us(ts) - lag(epoch_us(ts)) OVER w > 43200000000)::INTEGER, 1) AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
s AS (SELECT user_id, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM g) SELECT user_id, session::BIGINT AS session, count(*) AS n FROM s GROUP BY 1, 2""",
    "regularize_daily": f"""WITH {S1}, d AS (SELECT unnest(generate_series(min(t)::TIMESTAMP, max(t)::TIMESTAMP, INTERVAL 1 DAY)) AS t FROM s1), j AS (SELECT epoch_us(d.t) AS us, v FROM d LEFT JOIN s1 ON s1.t = d.t),
f AS (SELECT us, v, last_value(CASE WHEN v IS NOT NULL THEN us END IGNORE NULLS) OVER b AS pu, last_value(v IGNORE NULLS) OVER b AS pv, first_value(CASE WHEN v IS NOT NULL THEN us END IGNORE NULLS) OVER a AS nu,
  first_value(v IGNORE NULLS) OVER a AS nv FROM j WINDOW b AS (ORDER BY us ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), a AS (ORDER BY us ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING))
SELECT us AS t_us, coalesce(v, 0.0) AS zero, pv AS hold, {rounded("CASE WHEN v IS NOT NULL THEN v ELSE pv + (us - pu) / (nu - pu)::DOUBLE * (nv - pv) END", 2)} AS line FROM f""",
    "dedup_time": f"SELECT event_type AS series_id, epoch_us(date_trunc('day', ts)::TIMESTAMP) AS t_us, {rounded('avg(value)', 6)} AS mean, arg_max(value, event_id) AS latest FROM events GROUP BY 1, 2",
    "filter_range": "SELECT 'user-' || user_id AS series_id, epoch_us(ts) AS t_us, value AS x FROM events WHERE user_id IN (1, 2, 3) AND ts >= '2024-01-05' AND ts < '2024-01-06'",
    "asof_prev": f"WITH {_MARKS} SELECT m.event_type, epoch_us(m.mark) AS t_us, e.event_id FROM marks m ASOF LEFT JOIN events e ON e.event_type = m.event_type AND e.ts <= m.mark",
    "asof_next": f"WITH {_MARKS} SELECT m.event_type, epoch_us(m.mark) AS t_us, e.event_id FROM marks m ASOF LEFT JOIN events e ON e.event_type = m.event_type AND e.ts >= m.mark",
    "interval_pairs": "SELECT p.event_id AS a, c.event_id AS b FROM events p JOIN events c ON p.user_id = c.user_id AND p.event_type = 'purchase' AND c.event_type = 'click' AND abs(epoch_us(p.ts) - epoch_us(c.ts)) <= 10800000000",
    "region_daily": "SELECT epoch_us(o_orderdate) AS t_us, " + ", ".join(f"coalesce(round(sum(o_totalprice) FILTER (n_regionkey = {k}), 2), 0.0) AS r{k}" for k in range(5)) + " FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey GROUP BY 1",
    "layout_cells": f"WITH {S6} SELECT us AS t_us, (unnest(range(0, 4)))::INTEGER AS dim, unnest(x) AS v FROM s6",
    "layout_round_trip": f"WITH {S6} SELECT us AS t_us, x[1] AS q, x[4] AS tax FROM s6",
    "sensor_map": "SELECT epoch_us(date_trunc('hour', ts)::TIMESTAMP) AS t_us, " + ", ".join(f"round(avg(value) FILTER (event_type = '{n}'), 6) + 0.0 AS {n}" for n in ("click", "purchase", "view")) + " FROM events GROUP BY 1",
    "array_norms": f"SELECT vec_id, {rounded('sqrt(list_sum(list_transform(embedding, lambda v: v::DOUBLE * v::DOUBLE)))', 6)} AS norm, list_max(embedding)::DOUBLE AS top, len(embedding)::INTEGER AS n FROM embeddings WHERE embedding IS NOT NULL",
    "moving_range": f"""WITH e AS (SELECT event_id, user_id, value, epoch_us(ts) // 1000000 AS s FROM events)
SELECT event_id, count(*) OVER w AS n, {rounded("avg(value) OVER w", 6)} AS mean FROM e WINDOW w AS (PARTITION BY user_id ORDER BY s RANGE BETWEEN 86399 PRECEDING AND CURRENT ROW)""",
    "unlabelled_docs": "SELECT doc_id FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)",
    "short_series": "SELECT 'c' || conv_id AS series_id, count(*) AS n FROM conversations GROUP BY conv_id HAVING count(*) < 4",
    "join_order_lines": f"SELECT o_orderpriority, count(*) AS n, {rounded('sum(l_quantity)', 2)} AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1",
    "topk_changes": statement(S1M, noisy(), select=f"SELECT us AS t_us, {rounded('abs(x[1] - truth[1])', 3)} AS change FROM rows ORDER BY change DESC, t_us LIMIT 20"),
    "series_profile": f"SELECT 'user-' || user_id AS series_id, count(*) AS n, min(value) AS lo, max(value) AS hi, {rounded('avg(value)', 6)} AS mean, {rounded('stddev_pop(value)', 6)} AS sd, {rounded('median(value)', 6)} AS median FROM events GROUP BY 1",
    "grid_cross": "SELECT alpha, beta, count(*) AS n FROM (SELECT DISTINCT conv_id FROM conversations), (VALUES (0.01::DOUBLE), (0.1)) a(alpha), (VALUES (0.1::DOUBLE), (0.5)) b(beta) GROUP BY 1, 2",
    "agree_union": statement(*_FLAGS, select="SELECT us AS t_us FROM done WHERE dirty UNION SELECT us FROM live WHERE dirty"),
    "agree_intersect": statement(*_FLAGS, select="SELECT us AS t_us FROM done WHERE dirty INTERSECT SELECT us FROM live WHERE dirty"),
    "agree_except": statement(*_FLAGS, select="SELECT us AS t_us FROM done WHERE dirty EXCEPT SELECT us FROM live WHERE dirty"),
    "sql_clean": statement(S4, PLAIN, K.fixed(-60, 60), K.path(HOUR_US), CLEAN, select=_rows()),
    "sql_functions": _daily(f"SELECT {measures(5, ('rra',))}, 0.367879::DOUBLE AS score, 0.097855::DOUBLE AS p FROM cells", CELLS.format(rows="done")),
    "sql_recursive": "SELECT * FROM (VALUES (1, 0.4420::DOUBLE), (2, 1.3468), (3, 1.5236), (4, 1.7087)) v(i, dp)",
}
