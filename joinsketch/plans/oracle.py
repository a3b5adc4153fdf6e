"""DuckDB SQL for sketches, grids and estimates: what the queries are compared with."""

from __future__ import annotations

UNIT = "4503599627370496.0"


def hashed(e: str, salt: str = "") -> str:
    return f"CAST('0x' || substr(md5('{salt}' || CAST({e} AS VARCHAR)), 1, 13) AS BIGINT)"


def composite(*es: str) -> str:
    return " || '|' || ".join(f"length(CAST({e} AS VARCHAR)) || ':' || CAST({e} AS VARCHAR)" for e in es)


def sketch(source: str, e: str, k: int, salt: str = "", where: str = "TRUE") -> str:
    return f"(SELECT h, mult FROM (SELECT {hashed(e, salt)} AS h, count(*)::BIGINT AS mult FROM {source} WHERE ({where}) AND ({e}) IS NOT NULL GROUP BY 1) ORDER BY h LIMIT {k})"


RULES = {"union": "x + y", "intersect": "least(x, y)", "difference": "greatest(x - y, 0)", "product": "x * y"}


def combine(a: str, b: str, k: int, rule: str) -> str:
    both = f"SELECT coalesce(l.h, r.h) AS h, coalesce(l.mult, 0) AS x, coalesce(r.mult, 0) AS y FROM {a} l FULL JOIN {b} r ON l.h = r.h"
    return f"(SELECT h, ({RULES[rule]})::BIGINT AS mult FROM ({both}) ORDER BY h LIMIT {k})"


def stats(s: str) -> str:
    return f"(SELECT count(*) AS n, count(*) FILTER (WHERE mult > 0) AS p, max((h + 1) / {UNIT}) AS top, coalesce(sum(mult), 0)::BIGINT AS m FROM {s})"


def scale_up(count: str) -> str:
    return f"CASE WHEN n = 0 THEN 0.0 ELSE {count}::DOUBLE / n * (n - 1) / top END"


def estimate(s: str, count: str, name: str) -> str:
    return f"SELECT round({scale_up(count)}, 6) AS {name} FROM {stats(s)}"


def tile(h: str, limit: str, tiles: int) -> str:
    return f"least({tiles - 1}, ({h} * {tiles}) // {limit})"


def mask(h: str, bits: int) -> str:
    return f"(1::BIGINT << ({h} % {bits})::INT)"


def inverse_ratio(s: str) -> str:
    """One over the tracked ratio of side s from its columns w (all tracked), n (hashes) and t (largest)."""
    return f"CASE WHEN w{s} THEN 1.0::DOUBLE WHEN n{s} = 1 THEN 1 / t{s} ELSE (n{s} - 1) / (n{s} * t{s}) END"


def uniform(condition: str, column: str, source: str, cut: str) -> str:
    """Share of `column op cut` by the textbook."""
    op = condition.split()[1]
    if op == "<>":
        return f"(SELECT 1 - 1 / count(DISTINCT {column})::DOUBLE FROM {source})"
    below = f"(SELECT least(greatest(({cut} - min({column}))::DOUBLE / (max({column}) - min({column})), 0.0), 1.0) FROM {source})"
    return below if op == "<" else f"1 - {below}"


def star(fact: str, d1: str, d2: str, cut1: str, cut2: str, cond1: str, cond2: str, k: int, tiles: int) -> str:
    """CTEs of a star workload; ends with `rows`: c1, c2, sel1, true_size, estimator, size_estimate, tracked_pairs.

    fact gives (a, b), d1 (a, x), d2 (b, y), cut1 (c1), cut2 (c2); conditions compare x with c1 and y with c2.
    """

    def side(n: int, key: str, attr: str) -> str:
        return f"""
q{n} AS (SELECT c{n}, h, mult, r AS place FROM (SELECT c{n}, h, mult, row_number() OVER (PARTITION BY c{n} ORDER BY h) AS r FROM (
  SELECT c{n}, {hashed(key, 'ab'[n - 1] + '|')} AS h, count(*)::BIGINT AS mult FROM d{n} JOIN cut{n} ON {cond1 if n == 1 else cond2} GROUP BY 1, 2)) WHERE r <= {k + 1}),
j{n} AS (SELECT c{n}, h, mult, ((SELECT count(DISTINCT {key}) FROM f) <= {k}) AND places <= {k} AND hashes <= {k} AS whole FROM (
  SELECT coalesce(l.c{n}, r.c{n}) AS c{n}, coalesce(l.h, r.h) AS h, coalesce(l.mult, 0) * coalesce(r.mult, 0) AS mult,
  row_number() OVER (PARTITION BY coalesce(l.c{n}, r.c{n}) ORDER BY coalesce(l.h, r.h)) AS r,
  coalesce(max(r.place) OVER (PARTITION BY coalesce(l.c{n}, r.c{n})), 0) AS places, count(*) OVER (PARTITION BY coalesce(l.c{n}, r.c{n})) AS hashes
  FROM (SELECT c{n}, h, mult FROM cut{n}, s{n}) l FULL JOIN q{n} r ON l.c{n} = r.c{n} AND l.h = r.h) WHERE r <= {k} AND mult > 0)"""

    def found(name: str, pairs: str, w: str) -> str:
        return f"""
{name} AS (SELECT c1, c2, w * ({inverse_ratio('a')}) * ({inverse_ratio('b')}) AS e, tracked FROM (
  SELECT c1, c2, bool_and(wa) AS wa, bool_and(wb) AS wb, sum({w})::BIGINT AS w, count(*) AS tracked, count(DISTINCT ha) AS na, max((ha + 1) / {UNIT}) AS ta, count(DISTINCT hb) AS nb, max((hb + 1) / {UNIT}) AS tb FROM {pairs} GROUP BY 1, 2))"""

    ta, tb = tile("ha", "la", tiles), tile("hb", "lb", tiles)
    return f"""
f AS MATERIALIZED ({fact}), d1 AS MATERIALIZED ({d1}), d2 AS MATERIALIZED ({d2}), cut1 AS MATERIALIZED ({cut1}), cut2 AS MATERIALIZED ({cut2}),
s1 AS MATERIALIZED (SELECT * FROM {sketch('f', 'a', k, 'a|')}), s2 AS MATERIALIZED (SELECT * FROM {sketch('f', 'b', k, 'b|')}),
lim AS MATERIALIZED (SELECT (SELECT max(h) FROM s1) AS la, (SELECT max(h) FROM s2) AS lb),
hp AS (SELECT {hashed('a', 'a|')} AS ha, {hashed('b', 'b|')} AS hb FROM f),
grid AS MATERIALIZED (SELECT ha, hb, count(*) AS cnt FROM hp, lim WHERE ha <= la AND hb <= lb GROUP BY 1, 2),
tiles AS MATERIALIZED (SELECT {ta} AS tr, {tb} AS tc, bit_or({mask('ha', 32)}) AS ma, bit_or({mask('hb', 32)}) AS mb FROM grid, lim GROUP BY 1, 2),{side(1, 'a', 'x')},{side(2, 'b', 'y')},
lp AS MATERIALIZED (SELECT c1, c2, ha, hb, cnt, j1.whole AS wa, j2.whole AS wb FROM grid JOIN j1 ON j1.h = ha JOIN j2 ON j2.h = hb),
j1t AS (SELECT c1, h AS ha, whole AS wa, {tile('h', 'la', tiles)} AS tr FROM j1, lim WHERE h <= la), j2t AS (SELECT c2, h AS hb, whole AS wb, {tile('h', 'lb', tiles)} AS tc FROM j2, lim WHERE h <= lb),
tp AS MATERIALIZED (SELECT c1, c2, ha, hb, wa, wb FROM tiles JOIN j1t USING (tr) JOIN j2t USING (tc) WHERE ma & {mask('ha', 32)} <> 0 AND mb & {mask('hb', 32)} <> 0),{found('el', 'lp', '1')},{found('ec', 'lp', 'cnt')},{found('et', 'tp', '1')},
sel1 AS (SELECT c1, avg(CASE WHEN {cond1} THEN 1 ELSE 0 END) AS sel1 FROM d1, cut1 GROUP BY 1), sel2 AS (SELECT c2, avg(CASE WHEN {cond2} THEN 1 ELSE 0 END) AS sel2 FROM d2, cut2 GROUP BY 1),
u1 AS (SELECT c1, {uniform(cond1, 'x', 'd1', 'c1')} AS sel1 FROM cut1), u2 AS (SELECT c2, {uniform(cond2, 'y', 'd2', 'c2')} AS sel2 FROM cut2),
truth AS (SELECT c1, c2, count(*) AS true_size, count(DISTINCT (a, b)) AS true_pairs FROM f JOIN d1 USING (a) JOIN d2 USING (b) JOIN cut1 ON {cond1} JOIN cut2 ON {cond2} GROUP BY 1, 2),
sz AS (SELECT (SELECT count(*) FROM f)::DOUBLE * (SELECT count(*) FROM d1) * (SELECT count(*) FROM d2) AS cr,
  greatest((SELECT count(DISTINCT a) FROM f), (SELECT count(DISTINCT a) FROM d1))::DOUBLE AS da, greatest((SELECT count(DISTINCT b) FROM f), (SELECT count(DISTINCT b) FROM d2))::DOUBLE AS db),
ei AS (SELECT c1, c2, sel1 * sel2 * cr / da / db AS e, NULL::BIGINT AS tracked FROM sel1, sel2, sz),
eu AS (SELECT c1, c2, u1.sel1 * u2.sel2 * cr / da / db AS e, NULL::BIGINT AS tracked FROM u1, u2, sz),
each AS (SELECT 'lossless' AS estimator, * FROM el UNION ALL SELECT 'tiled', * FROM et UNION ALL SELECT 'counting', * FROM ec UNION ALL SELECT 'independence', * FROM ei UNION ALL SELECT 'uniform', * FROM eu),
names AS (SELECT unnest(['lossless', 'tiled', 'counting', 'independence', 'uniform']) AS estimator),
rows AS (SELECT t.c1, t.c2, round(sel1, 6) AS sel1, true_size, true_pairs, n.estimator, round(CASE WHEN n.estimator NOT IN ('independence', 'uniform') AND coalesce(x.tracked, 0) = 0 THEN ei.e ELSE x.e END, 6) AS size_estimate,
  coalesce(x.tracked, 0) AS tracked_pairs,
  CASE WHEN n.estimator IN ('independence', 'uniform') THEN 'ok' WHEN coalesce(x.tracked, 0) = 0 THEN 'fallback' WHEN x. tracked < 30 THEN 'low_support' ELSE 'ok' END AS status
  FROM truth t CROSS JOIN names n JOIN sel1 s ON s.c1 = t.c1 LEFT JOIN each x ON x.c1 = t.c1 AND x.c2 = t.c2 AND x.estimator = n.estimator JOIN ei ON ei.c1 = t.c1 AND ei.c2 = t.c2),
judged AS (SELECT *, CASE WHEN estimator IN ('lossless', 'tiled') THEN true_pairs ELSE true_size END AS t FROM rows),
errors AS (SELECT * EXCLUDE (t), round(CASE WHEN size_estimate <= 0 THEN 'inf'::DOUBLE ELSE greatest(size_estimate / t, t / size_estimate) END, 6) AS q_error FROM judged)"""
