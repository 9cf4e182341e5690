"""Pieces of the SQL that the queries are checked against."""

from __future__ import annotations

from sketchpress.sources.streams import TOKEN_SQL

TOK = f"SELECT token AS key FROM ({TOKEN_SQL})"


def counts(stream: str, by: str = "") -> str:
    return f"SELECT {by + ', ' if by else ''}key, count(*)::BIGINT AS f FROM ({stream}) GROUP BY ALL"


def cells(keys: str, width: int, d: int = 3, columns: str = "key, f") -> str:
    """Rows of keys with i, pos and sign for each hash."""
    return f"""SELECT {columns}, i, (('0x' || substr(md5(key), 8 * i + 1, 8))::BIGINT % {width})::INTEGER AS pos,
  CASE WHEN substr(md5('s' || chr(31) || key), i + 1, 1) >= '8' THEN 1 ELSE -1 END AS sign
FROM ({keys}), (VALUES {', '.join(f'({i})' for i in range(d))}) h(i)"""


def sketch(stream: str, width: int, kind: str = "cm", d: int = 3, by: str = "") -> str:
    more = by + ", " if by else ""
    if kind == "minmax":
        return f"SELECT pos, min(value)::BIGINT AS val FROM ({cells(stream, width, d, 'key, value')}) GROUP BY pos"
    change = "f * sign" if kind == "count" else "f"
    return f"SELECT {more}pos, sum({change})::BIGINT AS val FROM ({cells(counts(stream, by), width, d, more + 'key, f')}) GROUP BY ALL"


def answers(sk: str, keys: str, width: int, kind: str = "cm", d: int = 3, columns: str = "key, f", on: str = "pos") -> str:
    """keys with est, asked of a sketch (pos, val)."""
    each = f"SELECT c.*, s.val FROM ({cells(keys, width, d, columns)}) c LEFT JOIN ({sk}) s USING ({on})"
    pick = {"cm": "min(coalesce(val, 0))", "minmax": "max(val)", "count": "(list_sort(list((sign * coalesce(val, 0))::DOUBLE))[{0}] + list_sort(list((sign * coalesce(val, 0))::DOUBLE))[{1}]) / 2".format((d - 1) // 2 + 1, d // 2 + 1)}[kind]
    return f"SELECT {columns}, {pick} AS est FROM ({each}) GROUP BY {columns}"


def dense(sk: str, width: int) -> str:
    return f"SELECT r.pos::INTEGER AS pos, coalesce(s.val, 0)::BIGINT AS val FROM range({width}) r(pos) LEFT JOIN ({sk}) s ON s.pos = r.pos"


def folded(sk: str, lam: int, how: str, width: int = 0, strided: bool = False) -> str:
    slot = f"(pos % {-(-width // lam)})" if strided else f"(pos // {lam})"
    return f"SELECT {slot}::INTEGER AS slot, {how}(val)::BIGINT AS val FROM ({sk}) GROUP BY 1"


def unfolded(fold: str, lam: int, width: int) -> str:
    return f"SELECT r.pos::INTEGER AS pos, f.val FROM range({width}) r(pos) JOIN ({fold}) f ON f.slot = r.pos // {lam}"


def iterated(sk: str, width: int, lam: int, mu: int, rounds: int, statistic: str = "max", absent: bool = False) -> str:
    """WITH parts t0.. (pos, val, g, ind) and r0.. (cluster, rep) of the iterative method; absent: counters may hold nothing."""
    fan = 1 << mu
    value = {"max": "max(val)::DOUBLE", "min": "min(val)::DOUBLE", "mean": "sum(val)::DOUBLE / count(val)"}[statistic]
    empty = "'infinity'::DOUBLE" if statistic == "min" else "0.0"
    start = f"((((pos * 40503 + 12820163) % 2147483647 * 48271) % 2147483647) >> 8) & {fan - 1}"
    base = sk if absent else dense(sk, width)
    parts = [f"t0 AS MATERIALIZED (SELECT pos, val, pos // {lam} + 1 AS g, ({start})::INTEGER AS ind FROM (SELECT pos::BIGINT AS pos, val FROM ({base})))"]
    for t in range(rounds + 1):
        if t:
            each = f"SELECT a.pos, a.val, a.g, j, abs(coalesce(r.rep, {empty}) - a.val) AS away FROM t{t - 1} a CROSS JOIN range({fan}) x(j) LEFT JOIN r{t - 1} r ON r.cluster = a.g + j"
            parts.append(f"t{t} AS MATERIALIZED (SELECT pos, any_value(val) AS val, any_value(g) AS g, arg_min(j, (away, j))::INTEGER AS ind FROM ({each}) GROUP BY pos)")
        parts.append(f"r{t} AS MATERIALIZED (SELECT g + ind AS cluster, {value} AS rep FROM t{t} GROUP BY 1)")
    return "WITH " + ",\n".join(parts) + "\n"


def optimal_price(sk: str, width: int, lam: int, ignore_zero: bool = False) -> str:
    """(comp_error): the least total error of two neighbouring clusters, by recursion over the groups."""
    counted = "AND x.val > 0" if ignore_zero else ""
    return f"""WITH RECURSIVE base AS MATERIALIZED (
  SELECT pos, val, pos // {lam} + 1 AS g, row_number() OVER (PARTITION BY pos // {lam} ORDER BY val DESC, pos) AS rk FROM ({dense(sk, width)})
), split AS MATERIALIZED (
  SELECT g, k, coalesce(max(x.val) FILTER (rk <= k), 0) AS mu, count(*) FILTER (rk <= k {counted}) AS nu,
    coalesce(max(x.val) FILTER (rk > k), 0) AS ml, count(*) FILTER (rk > k {counted}) AS nl
  FROM base x, range({lam + 1}) s(k) GROUP BY g, k
), states AS MATERIALIZED (
  SELECT g, k AS s, mu AS lm, nu AS ln, ml AS rm, nl AS rn FROM split
  UNION ALL SELECT g, k + {lam + 1}, ml, nl, mu, nu FROM split
), walk AS (
  SELECT g, s, rm, rn, (lm * ln)::BIGINT AS cost FROM states WHERE g = 1
  UNION ALL
  SELECT b.g, b.s, any_value(b.rm), any_value(b.rn), min(w.cost + greatest(w.rm, b.lm) * (w.rn + b.ln))::BIGINT FROM walk w JOIN states b ON b.g = w.g + 1 GROUP BY b.g, b.s
)
SELECT (min(cost + rm * rn) - (SELECT sum(val) FROM base))::DOUBLE AS comp_error FROM walk WHERE g = {-(-width // lam)}"""


# errors of many methods over one stream, for groups (a column grp) of sketches


def _try_values(no: int, method: str, width: int, lam: int, mu: int, iters: int, ignore_zero: bool) -> list[str]:
    """Parts of WITH that end in v{no} (grp, pos, rep), from dense_{width} (grp, pos, val)."""
    base = f"dense_{width}"
    if method == "none":
        return [f"v{no} AS (SELECT grp, pos, val::DOUBLE AS rep FROM {base})"]
    if method in ("sum_fold", "max_fold"):
        return [f"v{no} AS (SELECT grp, pos, ({method[:3]}(val) OVER (PARTITION BY grp, pos // {lam}))::DOUBLE AS rep FROM {base})"]
    if method == "ic":
        fan, parts = 1 << mu, []
        start = f"((((pos * 40503 + 12820163) % 2147483647 * 48271) % 2147483647) >> 8) & {fan - 1}"
        parts.append(f"t{no}_0 AS MATERIALIZED (SELECT grp, pos, val, pos // {lam} + 1 AS g, ({start})::INTEGER AS ind FROM {base})")
        for t in range(iters + 1):
            if t:
                each = f"SELECT a.*, j, abs(coalesce(r.rep, 0) - a.val) AS away FROM t{no}_{t - 1} a CROSS JOIN range({fan}) x(j) LEFT JOIN r{no}_{t - 1} r ON r.grp = a.grp AND r.cluster = a.g + j"
                parts.append(f"t{no}_{t} AS MATERIALIZED (SELECT grp, pos, any_value(val) AS val, any_value(g) AS g, arg_min(j, (away, j))::INTEGER AS ind FROM ({each}) GROUP BY grp, pos)")
            parts.append(f"r{no}_{t} AS MATERIALIZED (SELECT grp, g + ind AS cluster, max(val)::DOUBLE AS rep FROM t{no}_{t} GROUP BY 1, 2)")
        return [*parts, f"v{no} AS (SELECT t.grp, pos, rep FROM t{no}_{iters} t JOIN r{no}_{iters} r ON r.grp = t.grp AND r.cluster = g + ind)"]
    counted = "FILTER (val > 0 AND {0})" if ignore_zero else "FILTER ({0})"
    up, down = counted.format("rk <= k"), counted.format("rk > k")
    many = f"count(*) {up} AS nu, count(*) {down} AS nl"
    return [
        f"b{no} AS MATERIALIZED (SELECT grp, pos, val, pos // {lam} + 1 AS g, row_number() OVER (PARTITION BY grp, pos // {lam} ORDER BY val DESC, pos) AS rk FROM {base})",
        f"c{no} AS (SELECT grp, g, k, coalesce(max(val) FILTER (rk <= k), 0) AS mu, {many}, coalesce(max(val) FILTER (rk > k), 0) AS ml FROM b{no}, range({lam + 1}) s(k) GROUP BY grp, g, k)",
        f"s{no} AS MATERIALIZED (SELECT grp, g, k AS s, mu AS lm, nu AS ln, ml AS rm, nl AS rn FROM c{no} UNION ALL SELECT grp, g, k + {lam}, ml, nl, mu, nu FROM c{no} WHERE k BETWEEN 1 AND {lam - 1})",
        f"""f{no} AS (SELECT grp, g, s, rm, rn, (lm * ln)::BIGINT AS cost, 0::BIGINT AS back FROM s{no} WHERE g = 1
  UNION ALL SELECT b.grp, b.g, b.s, any_value(b.rm), any_value(b.rn), min(w.cost + greatest(w.rm, b.lm) * (w.rn + b.ln))::BIGINT, arg_min(w.s, (w.cost + greatest(w.rm, b.lm) * (w.rn + b.ln), w.s))::BIGINT
  FROM f{no} w JOIN s{no} b ON b.grp = w.grp AND b.g = w.g + 1 GROUP BY b.grp, b.g, b.s)""",
        f"fm{no} AS MATERIALIZED (SELECT * FROM f{no})",
        f"""p{no} AS (SELECT grp, g, arg_min(s, (cost + rm * rn, s))::BIGINT AS s FROM fm{no} WHERE g = {-(-width // lam)} GROUP BY grp, g
  UNION ALL SELECT p.grp, p.g - 1, w.back FROM p{no} p JOIN fm{no} w ON w.grp = p.grp AND w.g = p.g AND w.s = p.s WHERE p.g > 1)""",
        f"i{no} AS MATERIALIZED (SELECT b.grp, pos, val, b.g, CASE WHEN {'val = 0' if ignore_zero else 'false'} THEN 0 WHEN s <= {lam} THEN (rk > s)::INTEGER ELSE (rk <= s - {lam})::INTEGER END AS ind FROM b{no} b JOIN p{no} p ON p.grp = b.grp AND p.g = b.g)",
        f"v{no} AS (SELECT grp, pos, max(val) OVER (PARTITION BY grp, g + ind)::DOUBLE AS rep FROM i{no})",
    ]


def evaluated(keys: str, tries: list, kind: str = "cm", d: int = 3, by: str = "", adding: bool = False, asked: str = "") -> str:
    """The rows of operators.evaluate for keys (grp, key, f). by: what grp is called in the rows; adding: all groups are
    asked and their answers add up."""
    widths = sorted({t.width for t in tries})
    parts = [f"keys AS MATERIALIZED ({keys})", "grps AS MATERIALIZED (SELECT DISTINCT grp FROM keys)"]
    parts.append(f"hashed AS MATERIALIZED (SELECT grp, key, f, i, ('0x' || substr(md5(key), 8 * i + 1, 8))::BIGINT AS word, CASE WHEN substr(md5('s' || chr(31) || key), i + 1, 1) >= '8' THEN 1 ELSE -1 END AS sign FROM keys, (VALUES {', '.join(f'({i})' for i in range(d))}) h(i))")
    if asked:
        parts.append(f"asking AS MATERIALIZED (SELECT 0 AS grp, key, f, i, ('0x' || substr(md5(key), 8 * i + 1, 8))::BIGINT AS word, 1 AS sign FROM ({asked}), (VALUES {', '.join(f'({i})' for i in range(d))}) h(i))")
    elif adding:
        parts.append("asking AS MATERIALIZED (SELECT key, sum(f)::BIGINT AS f, i, any_value(word) AS word, any_value(sign) AS sign FROM hashed GROUP BY key, i)")
    change = "f * sign" if kind == "count" else "f"
    for w in widths:
        parts.append(f"sk_{w} AS MATERIALIZED (SELECT grp, word % {w} AS pos, sum({change})::BIGINT AS val FROM hashed GROUP BY 1, 2)")
        parts.append(f"dense_{w} AS MATERIALIZED (SELECT g.grp, r.pos, coalesce(s.val, 0)::BIGINT AS val FROM grps g CROSS JOIN range({w}) r(pos) LEFT JOIN sk_{w} s ON s.grp = g.grp AND s.pos = r.pos)")
    rows = []
    for no, t in enumerate(tries):
        parts += _try_values(no, t.method, t.width, t.lam, t.mu, t.iters, t.ignore_zero)
        one = f"(list_sort(list(h.sign * v.rep))[{(d - 1) // 2 + 1}] + list_sort(list(h.sign * v.rep))[{d // 2 + 1}]) / 2" if kind == "count" else "min(v.rep)"
        source = "asking" if adding or asked else "hashed"
        on = f"v.pos = h.word % {t.width}" + ("" if adding else " AND v.grp = h.grp")
        each = f"SELECT v.grp, key, any_value(f) AS f, {one} AS est FROM {source} h JOIN v{no} v ON {on} GROUP BY v.grp, key"
        if adding:
            each = f"SELECT 0 AS grp, key, any_value(f) AS f, sum(est) AS est FROM ({each}) GROUP BY key"
        error = f"SELECT {'0 AS grp' if adding else 'v.grp'}, sum(abs(v.rep - b.val)) AS e, count(*) AS w FROM v{no} v JOIN dense_{t.width} b ON b.grp = v.grp AND b.pos = v.pos GROUP BY 1"
        grp = f"a.grp AS {by}, " if by else ""
        rows.append(f"""SELECT {grp}'{t.held}' AS held, '{t.method}' AS method, {t.lam}::INTEGER AS lam, {t.mu}::INTEGER AS mu, {t.width}::BIGINT AS width, {t.bytes()}::BIGINT AS bytes,
  {t.iters if t.method == 'ic' else int(t.method == 'dp')}::INTEGER AS iterations, count(*)::BIGINT AS n, round(sum(abs(est - f) / greatest(f, 1)) / count(*), 6) AS are, round(sum(abs(est - f)) / count(*), 6) AS aae,
  round(any_value(e), 6) AS comp_error, round(any_value(e) / any_value(w), 6) AS mean_comp_error, count(*) FILTER (est < f) AS under, count(*) FILTER (est > f) AS over
  FROM ({each}) a JOIN ({error}) e ON e.grp = a.grp GROUP BY a.grp""")
    return "WITH RECURSIVE " + ",\n".join(parts) + "\n" + "\nUNION ALL ".join(rows)


def conservative(stream: str, width: int, d: int) -> str:
    """(device, pos, val) of conservative sketches of rows (device, n, key), n counting each device's rows from 1. All
    devices take a step at once; each step makes the counters of a device anew."""
    low = ", ".join(f"w.c[h.at[{i + 1}] + 1]" for i in range(d))
    return f"""WITH RECURSIVE hashed AS MATERIALIZED (
  SELECT device, n, list(pos ORDER BY i) AS at FROM ({cells(stream, width, d, "device, key, n")}) GROUP BY device, n
), walk AS (
  SELECT device, 0::BIGINT AS n, list_transform(range({width}), lambda v: 0::BIGINT) AS c FROM (SELECT DISTINCT device FROM hashed)
  UNION ALL
  SELECT w.device, h.n, list_transform(w.c, lambda v, k: v + CASE WHEN list_contains(h.at, (k - 1)::INTEGER) AND v = least({low}) THEN 1 ELSE 0 END)
  FROM walk w JOIN hashed h ON h.device = w.device AND h.n = w.n + 1
), last AS (SELECT device, arg_max(c, n) AS c FROM walk GROUP BY device)
SELECT device, k::INTEGER AS pos, c[k + 1] AS val FROM last, range({width}) r(k) WHERE c[k + 1] > 0"""
