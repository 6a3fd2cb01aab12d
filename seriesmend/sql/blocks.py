"""Building blocks of the SQL counterparts: series, noise, path search, online replay, measures.

Every block is a list of common table expressions; a statement joins blocks and ends in a SELECT."""

from __future__ import annotations

DAY_US = "86400e6"


def uniform(*parts: str) -> str:
    """A number in (0, 1) from the MD5 of the parts."""
    return f"((('0x' || substr(md5(concat_ws('|', {', '.join(parts)})), 1, 8))::BIGINT + 0.5::DOUBLE) / 4294967296.0)"


def gaussian(*parts: str) -> str:
    """A standard normal number from two of them."""
    return f"(sqrt(-2.0 * ln({uniform(*parts, chr(39) + 'a' + chr(39))})) * cos(2.0 * 3.141592653589793 * {uniform(*parts, chr(39) + 'b' + chr(39))}))"


#: Added before coarse rounding, in both engines: they round exact halves differently.
OFF_TIES = 1.7e-7


def rounded(what: str, digits: int) -> str:
    """Rounded, without a negative zero and off exact halves."""
    return f"(round({what} + {OFF_TIES}, {digits}) + 0.0)" if digits <= 5 else f"(round({what}, {digits}) + 0.0)"


# ---- series: tables raw(sid, us, x DOUBLE[]) ----

S1 = """
s1 AS (SELECT o_orderdate AS t, epoch_us(o_orderdate) AS us, round(sum(o_totalprice), 2) AS v FROM orders GROUP BY 1, 2)"""

S1M = (
    S1
    + """,
s1m AS (SELECT us, round(avg(v) OVER (ORDER BY us ROWS BETWEEN 27 PRECEDING AND CURRENT ROW), 4) AS v FROM s1),
raw AS (SELECT 'orders' AS sid, us, [v] AS x FROM s1m)"""
)

S2 = """
raw AS (SELECT 'monthly' AS sid, epoch_us(date_trunc('month', o_orderdate)::TIMESTAMP) AS us, [round(sum(o_totalprice), 2)] AS x
  FROM orders GROUP BY date_trunc('month', o_orderdate))"""

S4 = """
raw AS (SELECT 'user-' || user_id AS sid, epoch_us(ts) AS us, [value] AS x FROM events)"""

S6 = """
s6 AS (SELECT epoch_us(l_shipdate) AS us,
    [round(sum(l_quantity), 4), round(sum(l_extendedprice), 2), round(avg(l_discount), 8), round(avg(l_tax), 8)] AS x
  FROM lineitem GROUP BY 1)"""

S6M = (
    S6
    + """,
raw AS (SELECT 'shipped' AS sid, us, [round(avg(x[1]) OVER w, 8), round(avg(x[2]) OVER w, 8), round(avg(x[3]) OVER w, 8), round(avg(x[4]) OVER w, 8)] AS x
  FROM s6 WINDOW w AS (ORDER BY us ROWS BETWEEN 27 PRECEDING AND CURRENT ROW))"""
)

S11 = """
e11 AS (SELECT event_type, epoch_us(date_trunc('hour', ts)::TIMESTAMP) AS us, value,
    (row_number() OVER (PARTITION BY event_type, user_id ORDER BY ts, event_id) = 1)::INTEGER AS fresh FROM events),
h11 AS (SELECT event_type, us, count(*) AS c, sum(value) AS v, sum(fresh) AS u FROM e11 GROUP BY 1, 2),
c11 AS (SELECT event_type, us, round(sum(c) OVER w, 6)::DOUBLE AS c, round(sum(v) OVER w, 6) AS v, round(sum(u) OVER w, 6)::DOUBLE AS u
  FROM h11 WINDOW w AS (PARTITION BY event_type ORDER BY us)),
raw AS (SELECT event_type || '-events' AS sid, us, [c] AS x FROM c11 UNION ALL SELECT event_type || '-value', us, [v] FROM c11
  UNION ALL SELECT event_type || '-users', us, [u] FROM c11)"""

S13 = """
raw AS (SELECT source AS sid, doc_id * 1000000 AS us, [n_chars::DOUBLE] AS x FROM documents)"""

S14 = """
raw AS (SELECT 'c' || conv_id AS sid, turn * 1000000 AS us, [length(text)::DOUBLE] AS x FROM conversations)"""

#: Moments of every series, lists over dimensions (over raw or noisy rows).
MOMENTS = """
{name}cell AS (SELECT sid, unnest(range(1, len(x) + 1)) AS d, unnest(x) AS v FROM {rows}),
{name}dim AS (SELECT sid, d, avg(v) AS mu, stddev_pop(v) AS sd FROM {name}cell GROUP BY 1, 2),
{name} AS (SELECT sid, list(mu ORDER BY d) AS mu, list(sd ORDER BY d) AS sd FROM {name}dim GROUP BY 1)"""


def moments(rows: str, name: str = "m") -> str:
    return MOMENTS.format(rows=rows, name=name)


_Z = "list_transform(range(1, len(x) + 1), lambda d: CASE WHEN sd[d] > 0 THEN power((x[d] - mu[d]) / sd[d], 2) ELSE 0 END)"


def score(alpha: float) -> str:
    """Soft score of x by lists mu and sd."""
    return f"round(exp(-{alpha} * sqrt(list_sum({_Z}))), 12)"


def noisy(rate: float = 0.2, scale: float = 0.3, seed: int = 42) -> str:
    """rows(sid, us, x, truth, injected): point-wise noise on raw."""
    hit = uniform(f"'{seed}'", "sid", "us", "'row'")
    g = gaussian(f"'{seed}'", "sid", "us", "(d - 1)")
    return f"""
tcell AS (SELECT sid, unnest(range(1, len(x) + 1)) AS d, unnest(x) AS v FROM raw),
tmom AS (SELECT sid, d, avg(v) AS mu FROM tcell GROUP BY 1, 2),
ncell AS (SELECT c.sid, c.us, c.d, c.v, {hit} < {rate} AS injected, c.v + {scale} * abs(t.mu) * {g} AS g
  FROM (SELECT sid, us, unnest(range(1, len(x) + 1)) AS d, unnest(x) AS v FROM raw) c JOIN tmom t USING (sid, d)),
rows AS MATERIALIZED (SELECT sid, us, list(CASE WHEN injected THEN round(g, 4) ELSE v END ORDER BY d) AS x, list(v ORDER BY d) AS truth, bool_or(injected) AS injected
  FROM ncell GROUP BY 1, 2)"""


PLAIN = """
rows AS MATERIALIZED (SELECT sid, us, x, x AS truth, false AS injected FROM raw)"""


def speed(a: str, b: str, unit: str, norm: bool) -> str:
    """Speed from row a to the later row b."""
    far = f"list_distance({b}.x, {a}.x)" if norm else f"({b}.x[1] - {a}.x[1])"
    return f"{far} / (({b}.us - {a}.us) / {unit})"


def robust(unit: str, norm: bool = False, c: float = 3.0) -> str:
    """b(sid, lo, hi): c times the median size of a step."""
    step = "list_distance(x, lag(x) OVER w)" if norm else "abs(x[1] - (lag(x) OVER w)[1])"
    low = "0.0" if norm else f"-{c} * median(v)"
    return f"""
steps AS (SELECT sid, {step} / nullif((us - lag(us) OVER w) / {unit}, 0) AS v FROM rows WINDOW w AS (PARTITION BY sid ORDER BY us)),
b AS (SELECT sid, {low} AS lo, {c} * median(v) AS hi FROM steps WHERE v IS NOT NULL GROUP BY sid)"""


def fixed(lo: float | str, hi: float | str) -> str:
    return f"""
b AS (SELECT DISTINCT sid, {lo}::DOUBLE AS lo, {hi}::DOUBLE AS hi FROM rows)"""


def path(unit: str, k: int | None = 5, alpha: float = 0.01, beta: float = 0.1, soft: bool = True, norm: bool = False) -> str:
    """o(sid, i, dp, prev) and r(sid, i, us, x, truth, injected, score): the dynamic program as a
    recursion that carries the list of weights of every series."""
    own = "r.score" if soft else "1.0::DOUBLE"
    weight = f"c.score * exp(-{beta} * ((c.us - a.us) / {unit}))" if soft else "1.0"
    most = "true" if k is None else f"nth <= {k}"
    return f"""{moments("rows")},
r AS MATERIALIZED (SELECT sid, (row_number() OVER (PARTITION BY sid ORDER BY us))::INTEGER AS i, us, x, truth, injected, {score(alpha)} AS score FROM rows JOIN m USING (sid)),
e AS (SELECT c.sid, c.i, a.i AS j, {weight} AS w, row_number() OVER (PARTITION BY c.sid, c.i ORDER BY a.i DESC) AS nth
  FROM r a JOIN r c ON a.sid = c.sid AND a.i < c.i AND a.us < c.us JOIN b ON b.sid = c.sid
  WHERE {speed("a", "c", unit, norm)} >= b.lo - 1e-12 AND {speed("a", "c", unit, norm)} <= b.hi + 1e-12),
near AS (SELECT * FROM e WHERE {most}),
k AS MATERIALIZED (SELECT r.sid, r.i, any_value({own}) AS score, coalesce(list(struct_pack(j := near.j, w := near.w) ORDER BY near.nth) FILTER (near.nth IS NOT NULL), []) AS p
  FROM r LEFT JOIN near ON near.sid = r.sid AND near.i = r.i GROUP BY r.sid, r.i),
d(sid, i, dps, prev) AS (SELECT DISTINCT sid, 0, []::DOUBLE[], 0 FROM r UNION ALL
  SELECT k.sid, k.i, list_append(d.dps, pick.v), pick.j FROM d JOIN k ON k.sid = d.sid AND k.i = d.i + 1,
  LATERAL (SELECT list_reduce(list_transform(k.p, lambda q: struct_pack(v := d.dps[q.j] + q.w, j := q.j)),
    lambda one, two: CASE WHEN two.v > one.v + 1e-12 THEN two ELSE one END, struct_pack(v := k.score, j := k.i)) AS s),
  LATERAL (SELECT s.v AS v, s.j AS j) pick),
o AS MATERIALIZED (SELECT d.sid, d.i, d.dps[d.i] AS dp, d.prev FROM d WHERE d.i > 0)"""


CLEAN = """
best AS (SELECT sid, max(dp) AS dp FROM o GROUP BY sid),
ends AS (SELECT o.sid, min(o.i) AS i FROM o JOIN best USING (sid) WHERE o.dp > best.dp - 1e-12 GROUP BY o.sid),
way(sid, i) AS (SELECT sid, i FROM ends UNION ALL SELECT o.sid, o.prev FROM way JOIN o ON o.sid = way.sid AND o.i = way.i WHERE o.prev <> way.i),
kept AS (SELECT r.*, way.i IS NOT NULL AS keep FROM r LEFT JOIN way ON way.sid = r.sid AND way.i = r.i),
f AS (SELECT *, last_value(CASE WHEN keep THEN us END IGNORE NULLS) OVER p AS pu, last_value(CASE WHEN keep THEN x END IGNORE NULLS) OVER p AS px,
    first_value(CASE WHEN keep THEN us END IGNORE NULLS) OVER n AS nu, first_value(CASE WHEN keep THEN x END IGNORE NULLS) OVER n AS nx
  FROM kept WINDOW p AS (PARTITION BY sid ORDER BY us ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW),
    n AS (PARTITION BY sid ORDER BY us ROWS BETWEEN CURRENT ROW AND UNBOUNDED FOLLOWING)),
done AS (SELECT sid, i, us, x, truth, injected, score, NOT keep AS dirty,
    CASE WHEN keep THEN x WHEN pu IS NULL THEN nx WHEN nu IS NULL THEN px
      ELSE list_transform(range(1, len(x) + 1), lambda d: px[d] + (us - pu) / (nu - pu)::DOUBLE * (nx[d] - px[d])) END AS clean FROM f)"""


def online(unit: str, window: int = 10, k: int = 5, alpha: float = 0.01, beta: float = 0.1) -> str:
    """anchor(sid, i, a) and live(sid, i, us, x, truth, injected, clean, dirty) of one-dimensional
    series: all windows are searched side by side, then one chain repairs the leaving rows."""
    return f"""
q AS MATERIALIZED (SELECT sid, (row_number() OVER (PARTITION BY sid ORDER BY us))::INTEGER AS i, us, x, truth, injected FROM rows),
win AS (SELECT a.sid, a.i AS og, c.i - a.i AS k, c.us, c.x FROM q a JOIN q c ON c.sid = a.sid AND c.i BETWEEN a.i AND a.i + {window - 1}),
wm AS (SELECT sid, og, avg(x[1]) AS mu, stddev_pop(x[1]) AS sd, count(*) AS n FROM win GROUP BY 1, 2),
ws AS MATERIALIZED (SELECT win.*, wm.n, round(exp(-{alpha} * CASE WHEN sd > 0 THEN abs((x[1] - mu) / sd) ELSE 0 END), 12) AS score FROM win JOIN wm USING (sid, og)),
wp AS (SELECT c.sid, c.og, c.k, a.k AS j, c.score * exp(-{beta} * ((c.us - a.us) / {unit})) AS w, row_number() OVER (PARTITION BY c.sid, c.og, c.k ORDER BY a.k DESC) AS nth
  FROM ws a JOIN ws c ON a.sid = c.sid AND a.og = c.og AND a.k >= 1 AND a.k < c.k AND a.us < c.us JOIN b ON b.sid = c.sid
  WHERE {speed("a", "c", unit, False)} >= b.lo - 1e-12 AND {speed("a", "c", unit, False)} <= b.hi + 1e-12),
wn AS (SELECT * FROM wp WHERE nth <= {k}),
wk AS MATERIALIZED (SELECT s.sid, s.og, s.k, s.score, coalesce(list(struct_pack(j := wn.j, w := wn.w) ORDER BY wn.nth) FILTER (wn.nth IS NOT NULL), []) AS p
  FROM ws s LEFT JOIN wn ON wn.sid = s.sid AND wn.og = s.og AND wn.k = s.k WHERE s.k >= 1 GROUP BY s.sid, s.og, s.k, s.score),
wd(sid, og, k, dps, roots) AS (SELECT DISTINCT sid, og, 0::BIGINT, []::DOUBLE[], []::BIGINT[] FROM ws UNION ALL
  SELECT wk.sid, wk.og, wk.k, list_append(wd.dps, pick.v), list_append(wd.roots, pick.root) FROM wd JOIN wk ON wk.sid = wd.sid AND wk.og = wd.og AND wk.k = wd.k + 1,
  LATERAL (SELECT list_reduce(list_transform(wk.p, lambda z: struct_pack(v := wd.dps[z.j] + z.w, root := wd.roots[z.j])),
    lambda one, two: CASE WHEN two.v > one.v + 1e-12 THEN two ELSE one END, struct_pack(v := wk.score, root := wk.k::BIGINT)) AS s),
  LATERAL (SELECT s.v AS v, s.root AS root) pick),
full_ AS (SELECT wd.*, list_max(dps) AS top FROM wd JOIN wm USING (sid, og) WHERE wd.k = wm.n - 1 AND wd.k > 0),
anchor AS (SELECT sid, og AS i, og + roots[list_position(list_transform(dps, lambda v: v > top - 1e-12), true)] AS a FROM full_),
g AS MATERIALIZED (SELECT q.sid, q.i, q.us, q.x[1] AS v, n.us AS au, n.x[1] AS av, b.lo, b.hi FROM q JOIN b USING (sid) LEFT JOIN anchor ON anchor.sid = q.sid AND anchor.i = q.i
  LEFT JOIN q n ON n.sid = q.sid AND n.i = anchor.a),
chain(sid, i, us, clean, dirty) AS (
  SELECT sid, i, us, CASE WHEN av IS NULL THEN v ELSE greatest(av - hi * ((au - us) / {unit}), least(av - lo * ((au - us) / {unit}), v)) END,
    CASE WHEN av IS NULL THEN false ELSE NOT (v >= av - hi * ((au - us) / {unit}) - 1e-12 AND v <= av - lo * ((au - us) / {unit}) + 1e-12) END FROM g WHERE i = 1
  UNION ALL
  SELECT g.sid, g.i, g.us,
    CASE WHEN inside THEN g.v WHEN g.av IS NULL THEN greatest(low, least(high, g.v)) ELSE c.clean + ((g.us - c.us) / {unit}) / ((g.au - c.us) / {unit}) * (g.av - c.clean) END, NOT inside
  FROM chain c JOIN g ON g.sid = c.sid AND g.i = c.i + 1,
  LATERAL (SELECT coalesce(greatest(c.clean + g.lo * ((g.us - c.us) / {unit}), g.av - g.hi * ((g.au - g.us) / {unit})), c.clean + g.lo * ((g.us - c.us) / {unit})) AS low,
    coalesce(least(c.clean + g.hi * ((g.us - c.us) / {unit}), g.av - g.lo * ((g.au - g.us) / {unit})), c.clean + g.hi * ((g.us - c.us) / {unit})) AS high),
  LATERAL (SELECT g.v >= low - 1e-12 AND g.v <= high + 1e-12 AS inside)),
live AS (SELECT q.*, [c.clean] AS clean, c.dirty FROM chain c JOIN q ON q.sid = c.sid AND q.i = c.i)"""


CELLS = """
cells AS (SELECT sid AS series_id, us, (unnest(range(0, len(x))))::INTEGER AS dim, unnest(truth) AS truth, unnest(x) AS dirty, unnest(clean) AS clean FROM {rows})"""

#: The measures over cells, by the names of the result.
MEASURES = {
    "rmse": "sqrt(avg((clean - truth) * (clean - truth)))",
    "mae": "avg(abs(clean - truth))",
    "rra": "1 - sum(abs(clean - truth)) / nullif(sum(abs(clean - dirty)) + sum(abs(dirty - truth)), 0)",
    "repair_l2": "sqrt(sum((clean - dirty) * (clean - dirty)))",
    "repair_l1": "sum(abs(clean - dirty))",
}


def measures(digits: int = 4, names=("rmse", "mae", "rra", "repair_l2", "repair_l1")) -> str:
    return ", ".join(f"{rounded(MEASURES[n], digits)} AS {n}" for n in names)


def weight(rows: str, alpha: float, beta: float, unit: str, name: str) -> str:
    """name(sid, n, kept, weight): path weight of the unchanged rows by the series' moments."""
    return f"""
{name}_s AS (SELECT t.sid, t.us, t.dirty, {score(alpha)} AS score FROM {rows} t JOIN m USING (sid)),
{name}_g AS (SELECT sid, score, coalesce((us - lag(us) OVER (PARTITION BY sid ORDER BY us)) / {unit}, 0) AS gap FROM {name}_s WHERE NOT dirty),
{name} AS (SELECT n.sid, n.n, coalesce(k.kept, 0) AS kept, coalesce(k.weight, 0.0) AS weight FROM (SELECT sid, count(*) AS n FROM {name}_s GROUP BY 1) n
  LEFT JOIN (SELECT sid, count(*) AS kept, sum(score * exp(-{beta} * gap)) AS weight FROM {name}_g GROUP BY 1) k USING (sid))"""


def statement(*blocks: str, select: str) -> str:
    return "WITH RECURSIVE " + ",".join(blocks) + "\n" + select
