"""DuckDB twins of the registered queries, put together from named common table expressions."""

from __future__ import annotations

import math
import re

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from density_release.functions.noise import sql_gaussian, sql_laplace, test_secret
from density_release.functions.privacy import Privacy, gaussian_sigma, sigma_for_rho, zcdp_of
from density_release.functions.tails import chi2_sf_sql

EPS, DELTA, SEED, H, T = 1.0, 1e-5, 11, 16, 24
SIGMA = gaussian_sigma(EPS, DELTA)
M = H * H
Q_BH, Q_WIDE = 1e-3, 5e-2
#: Under this secret the engine's own releases draw the noise that the twins repeat.
PRIVACY = Privacy(EPS, DELTA, secret=test_secret(SEED))
RHO = zcdp_of(EPS, DELTA)


def rounded(df: DataFrame, *names: str) -> DataFrame:
    for n in names:
        df = df.withColumn(n, F.round(F.col(n), 6) + F.lit(0.0))
    return df


def cells(view: str, h: int, t: int = 24, q: int | None = None) -> str:
    q = q or h
    inside = f"t BETWEEN 0 AND {t - 1} AND x_u >= 0 AND x_u < 1000000 AND y_u >= 0 AND y_u < 1000000"
    return f"SELECT t, CAST(x_u * {h} // 1000000 AS INT) AS i, CAST(y_u * {q} // 1000000 AS INT) AS j, count(*) AS n FROM {view} WHERE {inside} GROUP BY ALL"


def basis(n: int) -> str:
    return f"SELECT CAST(p AS INT) AS p, CAST(f AS INT) AS f, CASE WHEN f = 0 THEN CAST({math.sqrt(1 / n)!r} AS DOUBLE) ELSE CAST({math.sqrt(2 / n)!r} AS DOUBLE) END * cos(pi() * (2 * p + 1) * f / CAST({2 * n} AS DOUBLE)) AS c FROM range({n}) a(p), range({n}) b(f)"


def grid(h: int, t: int = 24, names: str = "t, i, j") -> str:
    a, b, c = (x.strip() for x in names.split(","))
    return f"SELECT CAST(x AS INT) AS {a}, CAST(y AS INT) AS {b}, CAST(z AS INT) AS {c} FROM range({t}) p(x), range({h}) q(y), range({h}) r(z)"


def dct2(source: str, b: str, value: str = "n") -> str:
    return f"SELECT t, u, b2.f AS v, sum(x * b2.c) AS theta FROM (SELECT t, j, b1.f AS u, sum({value} * b1.c) AS x FROM {source} JOIN {b} b1 ON i = b1.p GROUP BY ALL) JOIN {b} b2 ON j = b2.p GROUP BY ALL"


def idct2(source: str, b: str, value: str = "theta") -> str:
    return f"SELECT t, i, b2.p AS j, sum(x * b2.c) AS y FROM (SELECT t, v, b1.p AS i, sum({value} * b1.c) AS x FROM {source} JOIN {b} b1 ON u = b1.f GROUP BY ALL) JOIN {b} b2 ON v = b2.f GROUP BY ALL"


CTES = {
    "ev": "SELECT user_id AS uid, event_id AS rid, ts, CAST(floor((epoch_us(ts) - 1704067200000000) / 108000000000) AS INT) AS t, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, CAST(round(value * 100) AS BIGINT) AS cents FROM events",
    "w1": "SELECT uid, rid, t, k * 10000 AS x_u, least(cents, 25599) * 1000000 // 25600 AS y_u FROM ev",
    "town": "SELECT *, CAST(floor(sqrt(uid % 100)) AS BIGINT) AS c FROM ev",
    "w2": "SELECT uid, rid, t, greatest(0, least(999999, ((37 * c + 13) % 100) * 10000 + ((7919 * uid) % 601 - 300) * 150 + (k - 50) * 800 + abs(t - 12) * 3000)) AS x_u, greatest(0, least(999999, ((61 * c + 29) % 100) * 10000 + ((104729 * uid) % 601 - 300) * 150 + (least(cents, 20000) - 5000) * 4)) AS y_u FROM town",
    "w3": "SELECT o_custkey AS uid, (l_orderkey * 1000003 + l_linenumber * 7919 + l_partkey * 104729 + l_suppkey * 31 + CAST(l_quantity AS BIGINT) * 613) % 2147483647 AS rid, CAST((year(l_shipdate) - 1996) * 12 + month(l_shipdate) - 1 AS INT) AS t, (CAST(l_quantity AS BIGINT) - 1) * 20000 AS x_u, CAST(round(l_extendedprice * 100) AS BIGINT) * 1000000 // 10500000 AS y_u FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_shipdate >= '1996-01-01' AND l_shipdate < '1998-01-01'",
    "w4": "SELECT o_custkey AS uid, o_orderkey AS rid, CAST(floor((epoch_us(o_orderdate) - 788918400000000) / (210384000000000 / 24)) AS INT) AS t, CAST(round(o_totalprice * 100) AS BIGINT) * 1000000 // 50000100 AS x_u, (CAST(round(c_acctbal * 100) AS BIGINT) + 100000) * 1000000 // 1100100 AS y_u FROM orders JOIN customer ON o_custkey = c_custkey",
    "w5": "SELECT vec_id AS uid, vec_id AS rid, label AS t, CAST(floor((CAST(embedding[1] AS DOUBLE) + 0.5) * 1000000) AS BIGINT) AS x_u, CAST(floor((CAST(embedding[2] AS DOUBLE) + 0.5) * 1000000) AS BIGINT) AS y_u FROM embeddings",
    "w6": "SELECT doc_id, lang, source, CAST(floor(log2(n_chars) + 1e-9) AS INT) AS bucket FROM documents WHERE n_chars > 0",
    "c1": cells("w1", 25),
    "c2": cells("w2", H),
    "c2f": cells("w2", 32),
    "c3": cells("w3", 25),
    "c4": cells("w4", 25),
    "c5": cells("w5", 16, 10),
    "b10": basis(10),
    "b16": basis(H),
    "g16": grid(H),
    "f16": grid(H, names="t, u, v"),
    "dense2": "SELECT t, i, j, coalesce(n, 0) AS n FROM g16 LEFT JOIN c2 USING (t, i, j)",
    "theta": dct2("c2", "b16"),
    "noisy": f"SELECT t, u, v, coalesce(theta, 0) + CAST({SIGMA!r} AS DOUBLE) * {sql_gaussian(SEED)} AS theta FROM f16 LEFT JOIN theta USING (t, u, v)",
    "spec": f"SELECT u, v, sum(theta * theta) / CAST({SIGMA**2!r} AS DOUBLE) AS energy FROM noisy GROUP BY ALL",
    "pv": f"SELECT u, v, energy, {chi2_sf_sql('energy', T)} AS p FROM spec",
    "ranked": "SELECT *, row_number() OVER (ORDER BY p, u, v) AS r FROM pv",
    "sel": f"SELECT u, v, energy, p FROM ranked WHERE p <= (SELECT max(p) FROM ranked WHERE p <= r * {Q_BH / M!r})",
    "selw": f"SELECT u, v, energy, p FROM ranked WHERE p <= (SELECT max(p) FROM ranked WHERE p <= r * {Q_WIDE / M!r})",
    "hull": "SELECT CAST(coalesce(max(u), 0) + 1 AS INT) AS bu, CAST(coalesce(max(v), 0) + 1 AS INT) AS bv, count(*) AS R FROM sel",
    "trunc": "SELECT t, u, v, theta FROM noisy, hull WHERE u < bu AND v < bv",
    "rec": idct2("trunc", "b16"),
    "lev": "SELECT p, sum(c * c) AS s FROM b16, hull WHERE f < bu GROUP BY p",
    "lev2": "SELECT p, sum(c * c) AS s FROM b16, hull WHERE f < bv GROUP BY p",
    "wmap": f"SELECT a.p AS i, b.p AS j, a.s * b.s AS w, 1.0 / (CAST({SIGMA**2!r} AS DOUBLE) * a.s * b.s + CAST({1e-6 * SIGMA**2!r} AS DOUBLE)) AS weight FROM lev a, lev2 b",
    "za": f"SELECT t, u, v, theta, {sql_gaussian(SEED + 1)} AS z FROM trunc",
    "zb": f"SELECT t, u, v, theta, {sql_gaussian(SEED + 2)} AS z FROM trunc",
    "pairs": f"SELECT t, u, v, theta, z, theta + CAST({SIGMA!r} AS DOUBLE) * z AS plus, theta - CAST({SIGMA!r} AS DOUBLE) * z AS minus FROM za",
    "pairsb": f"SELECT t, u, v, theta, z, theta + CAST({SIGMA!r} AS DOUBLE) * z AS plus, theta - CAST({SIGMA!r} AS DOUBLE) * z AS minus FROM zb",
    "frame_loss": f"SELECT t, sum((0.5 * plus - minus) * (0.5 * plus - minus)) AS loss, 4 * CAST({SIGMA**2!r} AS DOUBLE) * sum(z * z) AS control FROM pairs GROUP BY t",
    "gain": f"SELECT u, v, least(1.0, greatest(0.0, (avg(theta * theta) - CAST({SIGMA**2!r} AS DOUBLE)) / (avg(theta * theta) + CAST({SIGMA**2!r} AS DOUBLE)))) AS gain FROM trunc GROUP BY ALL",
    "gained": "SELECT t, u, v, theta * gain AS theta FROM trunc JOIN gain USING (u, v)",
    "cleaned": idct2("gained", "b16"),
    "cellnoise": f"SELECT t, i, j, n + CAST({SIGMA!r} AS DOUBLE) * {sql_gaussian(SEED + 3, 't', 'i', 'j')} AS y FROM dense2",
    "queries_": "SELECT id AS qid, CAST((id * 48271 + 7919 + 0 * 104729 + 17) % 2147483647 * 16807 % 2147483647 % 24 AS INT) AS t, CAST((id * 48271 + 7919 + 1 * 104729 + 17) % 2147483647 * 16807 % 2147483647 % 16 AS INT) AS i, CAST((id * 48271 + 7919 + 2 * 104729 + 17) % 2147483647 * 16807 % 2147483647 % 16 AS INT) AS j FROM range(500) x(id)",
    "hotq": "SELECT id AS qid, CAST((id * 48271 + 3 * 7919 + 0 * 104729 + 17) % 2147483647 * 16807 % 2147483647 % 24 AS INT) AS t, CAST((id * 48271 + 3 * 7919 + 1 * 104729 + 17) % 2147483647 * 16807 % 2147483647 % 16 AS INT) AS qi, CAST((id * 48271 + 3 * 7919 + 2 * 104729 + 17) % 2147483647 * 16807 % 2147483647 % 16 AS INT) AS qj FROM range(200) x(id)",
    "hot_rows": "SELECT qid, sqrt(CAST((i - qi) * (i - qi) + (j - qj) * (j - qj) AS DOUBLE)) AS d, i, j, CAST(n AS DOUBLE) AS x FROM hotq JOIN dense2 USING (t) WHERE abs(i - qi) <= 2 AND abs(j - qj) <= 2",
    "hot_true": "SELECT qid, coalesce(o.d, p.d) AS d, coalesce(o.i, p.i) AS i, coalesce(o.j, p.j) AS j, o.d IS NOT NULL AS found FROM (SELECT qid, d, i, j FROM hot_rows QUALIFY row_number() OVER (PARTITION BY qid ORDER BY x DESC, d, i, j) = 1) p LEFT JOIN (SELECT qid, d, i, j FROM hot_rows WHERE x > 8 QUALIFY row_number() OVER (PARTITION BY qid ORDER BY d, i, j) = 1) o USING (qid)",
    "hot_rows2": "SELECT qid, sqrt(CAST((i - qi) * (i - qi) + (j - qj) * (j - qj) AS DOUBLE)) AS d, i, j, y AS x FROM hotq JOIN cellnoise USING (t) WHERE abs(i - qi) <= 2 AND abs(j - qj) <= 2",
    "hot_made": "SELECT qid, coalesce(o.d, p.d) AS d FROM (SELECT qid, d FROM hot_rows2 QUALIFY row_number() OVER (PARTITION BY qid ORDER BY x DESC, d, i, j) = 1) p LEFT JOIN (SELECT qid, d FROM hot_rows2 WHERE x > 8 QUALIFY row_number() OVER (PARTITION BY qid ORDER BY d, i, j) = 1) o USING (qid)",
    "g25": grid(25),
    "dense3": "SELECT t, i, j, coalesce(n, 0) AS n FROM g25 LEFT JOIN c3 USING (t, i, j)",
    "z3": "SELECT i, j, t, CAST(n AS DOUBLE) AS n, n - avg(n) OVER (PARTITION BY i, j) AS z FROM dense3",
    "lagged": "SELECT i, j, n, z, lag(z, 1) OVER w AS z1, lag(z, 2) OVER w AS z2, lag(z, 3) OVER w AS z3 FROM z3 WINDOW w AS (PARTITION BY i, j ORDER BY t)",
    "acf": "SELECT i, j, sum(z * z) AS own, sum(z * z1) AS a1, sum(z * z2) AS a2, sum(z * z3) AS a3 FROM lagged GROUP BY i, j",
    "season": "SELECT i, j FROM acf WHERE own > 0 AND abs(a3 / own) > 1.645 * sqrt((1 + 2 * ((a1 / own) * (a1 / own) + (a2 / own) * (a2 / own))) / 24)",
}


def with_ctes(sql: str) -> str:
    """``sql`` behind the expressions that it needs, in order."""
    need: list[str] = []

    def add(text: str) -> None:
        for name in CTES:
            if name not in need and re.search(rf"\b{name}\b(?!\s*\.\s*\w+\s*\()", text) and _used(name, text):
                add(CTES[name])
                if name not in need:
                    need.append(name)

    add(sql)
    return "WITH " + ", ".join(f"{n} AS ({CTES[n]})" for n in need) + " " + sql if need else sql


def _used(name: str, text: str) -> bool:
    """Whether the text reads from the expression: its name stands behind FROM, JOIN or a comma of a FROM list."""
    return re.search(rf"(?:\bFROM\b|\bJOIN\b|,)\s*{name}\b", text) is not None


def r6(x: str) -> str:
    return f"round({x}, 6) + 0.0"


def bh(q: float, m: int = M) -> str:
    return f"p <= (SELECT max(p) FROM rk WHERE p <= r * {q / m!r})"


HULL = "SELECT CAST(coalesce(max(u), 0) + 1 AS INT) AS bu, CAST(coalesce(max(v), 0) + 1 AS INT) AS bv, count(*) AS n FROM se"
ROBUST = "SELECT CAST(ceil(coalesce(quantile_cont(u, 0.95), 0.0) + 1 - 1e-9) AS INT) AS bu, CAST(ceil(coalesce(quantile_cont(v, 0.95), 0.0) + 1 - 1e-9) AS INT) AS bv, count(*) AS n FROM se"


def release(final: str, sigma: float = SIGMA, select: str = bh(Q_BH), band: str = HULL, noise: str = "gaussian", coef: str = "theta", keep: str = "u < bu AND v < bv") -> str:
    """``final`` over a release from its start: noisy ``nz``, energies and tails ``sp``, ranked ``rk``, selected ``se``, band ``hl``, kept ``tr``, cells ``ot``."""
    draw = sql_laplace(SEED) if noise == "laplace" else sql_gaussian(SEED)
    one, d = (f"2 * abs(theta) / CAST({sigma!r} AS DOUBLE)", 2 * T) if noise == "laplace" else (f"theta * theta / CAST({sigma**2!r} AS DOUBLE)", T)
    kept = "SELECT nz.* FROM nz LEFT JOIN (SELECT u, v, 1 AS own FROM se) USING (u, v), (SELECT count(*) AS n FROM se) WHERE own = 1 OR (n = 0 AND u = 0 AND v = 0)" if keep == "mask" else f"SELECT nz.* FROM nz, hl WHERE {keep}"
    return f"""SELECT * FROM (WITH nz AS (SELECT t, u, v, coalesce(theta, 0) + CAST({sigma!r} AS DOUBLE) * {draw} AS theta FROM f16 LEFT JOIN {coef} USING (t, u, v)),
sp AS (SELECT u, v, energy, {chi2_sf_sql('energy', d)} AS p FROM (SELECT u, v, sum({one}) AS energy FROM nz GROUP BY ALL)),
rk AS (SELECT *, row_number() OVER (ORDER BY p, u, v) AS r FROM sp), se AS (SELECT u, v FROM rk WHERE {select}), hl AS ({band}), tr AS ({kept}), ot AS ({idct2('tr', 'b16')}) {final})"""


CELLS = "SELECT g.t, g.i, g.j, round(coalesce(y, 0), 6) + 0.0 AS y FROM g16 g LEFT JOIN ot USING (t, i, j)"


def uniform_grid(noise: str = "gaussian") -> str:
    """Blocks of equal size, their side from the noisy total of a slice."""
    lap = noise == "laplace"
    draw, one, two = (sql_laplace, 1 / (0.05 * EPS), 1 / (0.95 * EPS)) if lap else (sql_gaussian, sigma_for_rho(0.05 * RHO), sigma_for_rho(0.95 * RHO))
    return f"""SELECT * FROM (WITH tot AS (SELECT t, sum(n) + CAST({one!r} AS DOUBLE) * {draw(SEED, 't', '0', '0')} AS total FROM dense2 GROUP BY t),
side AS (SELECT t, CAST(least(16, greatest(1, round(sqrt(greatest(0.0, total) * {0.95 * EPS!r} / 10.0)))) AS INT) AS m FROM tot),
own AS (SELECT t, i, j, n, CAST(floor(least((i + 0.5) * m / 16.0, m - 1e-9)) AS INT) AS bi, CAST(floor(least((j + 0.5) * m / 16.0, m - 1e-9)) AS INT) AS bj FROM dense2 JOIN side USING (t)),
blk AS (SELECT t, bi, bj, sum(n) AS s, count(*) AS c FROM own GROUP BY ALL)
SELECT t, i, j, {r6(f"(s + CAST({two!r} AS DOUBLE) * {draw(SEED + 1, 't', 'bi', 'bj')}) / c")} AS y FROM own JOIN blk USING (t, bi, bj))"""


def adaptive_grid() -> str:
    """Two levels, the second sized by the first, reconciled by equal variances."""
    one, two = sigma_for_rho(0.05 * RHO), sigma_for_rho(0.5 * 0.95 * RHO)
    return f"""SELECT * FROM (WITH tot AS (SELECT t, sum(n) + CAST({one!r} AS DOUBLE) * {sql_gaussian(SEED, 't', '0', '0')} AS total FROM dense2 GROUP BY t),
side AS (SELECT t, CAST(least(16, greatest(10, CAST(least(16, greatest(1, round(sqrt(greatest(0.0, total) * {0.95 * EPS!r} / 10.0)))) AS INT) // 4)) AS INT) AS m FROM tot),
own AS (SELECT t, m, i, j, n, CAST(floor(least((i + 0.5) * m / 16.0, m - 1e-9)) AS INT) AS p, CAST(floor(least((j + 0.5) * m / 16.0, m - 1e-9)) AS INT) AS q FROM dense2 JOIN side USING (t)),
top AS (SELECT *, s + CAST({two!r} AS DOUBLE) * {sql_gaussian(SEED + 1, 't', 'p', 'q')} AS x FROM (SELECT t, p, q, sum(n) AS s, min(i) AS i0, min(j) AS j0, count(DISTINCT i) AS li, count(DISTINCT j) AS lj FROM own GROUP BY ALL)),
cut AS (SELECT *, CAST(least(li, lj, greatest(1, round(sqrt(greatest(0.0, x) * 0.5 * {0.95 * EPS!r} / 5.0)))) AS INT) AS m2 FROM top),
kid AS (SELECT o.*, x, m2, CAST(floor(least((i - i0 + 0.5) * m2 / li, m2 - 1e-9)) AS INT) AS a, CAST(floor(least((j - j0 + 0.5) * m2 / lj, m2 - 1e-9)) AS INT) AS b FROM own o JOIN cut USING (t, p, q)),
noisy_kid AS (SELECT t, p, q, a, b, m2, x, c, s + CAST({two!r} AS DOUBLE) * {sql_gaussian(f'{SEED + 2} + p * m + q', 't', 'a', 'b')} AS y FROM (SELECT t, m, p, q, a, b, m2, x, sum(n) AS s, count(*) AS c FROM kid GROUP BY ALL)),
made AS (SELECT t, p, q, a, b, c, y + ((m2 * m2 * x + sum(y) OVER w) / (1 + m2 * m2) - sum(y) OVER w) / (m2 * m2) AS y FROM noisy_kid WINDOW w AS (PARTITION BY t, p, q))
SELECT t, i, j, {r6('y / c')} AS y FROM kid JOIN (SELECT t, p, q, a, b, c, y FROM made) USING (t, p, q, a, b))"""


def stripes(stripe: str, along: str, place: str, row: str, b: int) -> str:
    """A two-level tree over each stripe: noisy leaves and their parents, made consistent."""
    s, up = sigma_for_rho(RHO, 2**0.5), b * b - b
    width = {"i": H, "j": H, "t": b * b}[along]
    other = [c for c in ("t", "i", "j") if c != along]
    full = f"(SELECT CAST(x AS INT) AS {along} FROM range({width}) a(x))"
    return f"""SELECT * FROM (WITH leaf AS (SELECT {', '.join(f'k.{c} AS {c}' for c in other)}, f.{along}, f.{along} // {b} AS h, coalesce(n, 0) AS n FROM (SELECT DISTINCT {', '.join(other)} FROM g16) k CROSS JOIN {full} f LEFT JOIN dense2 d ON {' AND '.join(f'd.{c} = k.{c}' for c in other)} AND d.{along} = f.{along}),
low AS (SELECT *, n + CAST({s!r} AS DOUBLE) * {sql_gaussian(SEED, place, row, along)} AS z FROM leaf),
high AS (SELECT {', '.join(other)}, h, s + CAST({s!r} AS DOUBLE) * {sql_gaussian(SEED + 1, place, row, 'h')} AS x, zs FROM (SELECT {', '.join(other)}, h, sum(n) AS s, sum(z) AS zs FROM low GROUP BY ALL))
SELECT t, i, j, {r6(f'z + (({up} * x + {b - 1} * zs) / {b * b - 1} - zs) / {b}')} AS y FROM low JOIN high USING ({', '.join(other)}, h) WHERE {along} < {24 if along == 't' else H})"""


def bayes_chain() -> str:
    """Slice, row given slice, column given row: noisy, clipped, normalised, multiplied."""
    total, s = sigma_for_rho(0.05 * RHO), sigma_for_rho(0.95 / 3 * RHO)
    noisy_ = lambda k, a, b: f"greatest(0.0, coalesce(sum(n), 0) + CAST({s!r} AS DOUBLE) * {sql_gaussian(SEED, str(k), a, b)})"
    share = lambda n, mass: f"CASE WHEN {mass} > 0 THEN x / {mass} ELSE 1.0 / {n} END"
    return f"""SELECT * FROM (WITH a AS (SELECT t, {noisy_(0, 't', '0')} AS x FROM dense2 GROUP BY t), pa AS (SELECT t, {share(24, '(sum(x) OVER ())')} AS pa FROM a),
b AS (SELECT t, i, {noisy_(1, 't', 'i')} AS x FROM dense2 GROUP BY t, i), pb AS (SELECT t, i, {share(16, '(sum(x) OVER (PARTITION BY t))')} AS pb FROM b),
c AS (SELECT i, j, {noisy_(2, 'i', 'j')} AS x FROM dense2 GROUP BY i, j), pc AS (SELECT i, j, {share(16, '(sum(x) OVER (PARTITION BY i))')} AS pc FROM c),
n AS (SELECT greatest(1.0, sum(n) + CAST({total!r} AS DOUBLE) * {sql_gaussian(SEED, '0', '0', '0')}) AS total FROM dense2)
SELECT t, i, j, {r6('total * pa * pb * pc')} AS y FROM pa JOIN pb USING (t) JOIN pc USING (i), n)"""


def first_step(final: str, lam: float = 0.5) -> str:
    """One training step of the gain from one half, with the control variate: gradients of both draws, step size, new gains."""
    c = 4 * SIGMA**2
    return f"""SELECT * FROM (WITH fa AS (SELECT t, sum((0.5 * plus - minus) * (0.5 * plus - minus)) AS l, CAST({c!r} AS DOUBLE) * sum(z * z) AS c FROM pairs GROUP BY t),
fb AS (SELECT t, sum((0.5 * plus - minus) * (0.5 * plus - minus)) AS l, CAST({c!r} AS DOUBLE) * sum(z * z) AS c FROM pairsb GROUP BY t),
gr AS (SELECT u, v, ga, gb FROM (SELECT u, v, 2.0 * sum((0.5 * plus - minus) * plus) / 24 AS ga FROM pairs GROUP BY ALL) JOIN (SELECT u, v, 2.0 * sum((0.5 * plus - minus) * plus) / 24 AS gb FROM pairsb GROUP BY ALL) USING (u, v)),
st AS (SELECT loss, loss - {lam!r} * (c - CAST({c!r} AS DOUBLE) * bu * bv) AS cv_loss, g2, vv, least(1.0, greatest(0.0, loss - {lam!r} * (c - CAST({c!r} AS DOUBLE) * bu * bv) - CAST({2 * SIGMA**2!r} AS DOUBLE) * bu * bv) / (g2 + vv + 1e-12)) AS eta
  FROM (SELECT avg(l) AS loss, avg(c) AS c FROM (SELECT * FROM fa UNION ALL SELECT * FROM fb)), (SELECT sum((ga + gb) * (ga + gb)) / 4 AS g2, sum((ga - gb) * (ga - gb)) / 4 AS vv FROM gr), hull),
nw AS (SELECT t, u, v, theta * (0.5 - eta * (ga + gb) / 2) AS theta FROM trunc JOIN gr USING (u, v), st), ot AS ({idct2('nw', 'b16')}) {final})"""
