"""SQL of the oracles: possible worlds, characteristic functions, survival products.  Independent of the engine's kernels."""

from __future__ import annotations

KEEP = 5e-7
#: Added before rounding to so many digits, on both sides, so that decimal ties fall alike.
NUDGE = {2: 1.23456789e-6, 4: 1.23456789e-7, 6: 1.23456789e-10}


def nudged(sql: str) -> str:
    """The statement with the nudge inside each round(x, digits)."""
    out, at = [], 0
    while (i := sql.find("round(", at)) >= 0:
        depth, j, comma = 1, i + 6, -1
        while depth:
            c = sql[j]
            depth += (c == "(") - (c == ")")
            if c == "," and depth == 1:
                comma = j
            j += 1
        if comma < 0:  # round to whole numbers
            out.append(sql[at : i + 6])
            at = i + 6
            continue
        digits = int(sql[comma + 1 : j - 1])
        out.append(f"{sql[at:i]}round({nudged(sql[i + 6 : comma])} + {NUDGE[digits]!r}{sql[comma:j]}")
        at = j
    return "".join(out) + sql[at:]


def shown(sql: str, columns: str) -> str:
    return f"SELECT {columns}, round(prob, 6) AS prob FROM ({sql}) q WHERE prob >= {KEEP}"


def worlds(rows: str, keys: list[str]) -> str:
    """CTEs ending in w: keys, world w, mass, and c, s, mn, mx, pr of the tuples that are there.  rows: keys, v, p."""
    k = "".join(f"{x}, " for x in keys)
    over = f"PARTITION BY {', '.join(keys)} " if keys else ""
    there = "FILTER (WHERE (w >> i) & 1 = 1)"
    return f"""WITH t AS ({rows}), i AS (SELECT *, CAST(row_number() OVER ({over}ORDER BY v, p) - 1 AS BIGINT) AS i, CAST(count(*) OVER ({over}) AS BIGINT) AS n FROM t),
 x AS (SELECT *, unnest(range(CAST(0 AS BIGINT), CAST(1 AS BIGINT) << n)) AS w FROM i),
 w AS (SELECT {k}w, product(CASE WHEN (w >> i) & 1 = 1 THEN p ELSE 1 - p END) AS mass, count(*) {there} AS c, CAST(coalesce(sum(v) {there}, 0) AS BIGINT) AS s,
 min(v) {there} AS mn, max(v) {there} AS mx, CAST(coalesce(product(v) {there}, 1) AS BIGINT) AS pr FROM x GROUP BY {k}w)"""


def by_worlds(rows: str, keys: list[str], values: dict[str, str]) -> str:
    names = "".join(f", {n}" for n in values)
    k = ", ".join(keys)
    inner = f"{worlds(rows, keys)} SELECT {k + ', ' if k else ''}{', '.join(f'{e} AS {n}' for n, e in values.items())}, sum(mass) AS prob FROM w GROUP BY ALL"
    return shown(inner, (k + names) if k else names[2:])


def inversion(rows: str, keys: list[str], re: str, im: str, bound: str, low: str = "0") -> str:
    """keys, val, prob of a sum of independent terms with characteristic factors re + i im at angle th; bound: an aggregate
    over the rows for the largest value less the least, low: for the least."""
    k = "".join(f"{x}, " for x in keys)
    on = f"USING ({', '.join(keys)})" if keys else "ON true"
    by = f"GROUP BY {', '.join(keys)}" if keys else ""
    return f"""WITH t AS ({rows}), n AS (SELECT {k}CAST({bound} AS BIGINT) AS m, CAST({low} AS BIGINT) AS low FROM t {by}),
 a AS (SELECT *, unnest(range(CAST(0 AS BIGINT), m + 1)) AS j FROM n), b AS (SELECT *, 2 * pi() * j / (m + 1) AS th FROM a),
 f AS (SELECT {k}j, m, low, sum(0.5 * ln(greatest(pow({re}, 2) + pow({im}, 2), 1e-300))) AS lr, sum(atan2({im}, {re})) AS ph FROM t JOIN b {on} GROUP BY {k}j, m, low),
 g AS (SELECT *, unnest(range(CAST(0 AS BIGINT), m + 1)) AS k FROM f)
 SELECT {k}k + low AS val, avg(exp(lr) * cos(ph - 2 * pi() * j * (k + low) / (m + 1))) AS prob FROM g GROUP BY {k}k, low"""


def count_inversion(rows: str, keys: list[str]) -> str:
    return inversion(rows, keys, "(1 - p + p * cos(th))", "(p * sin(th))", "count(*)")


def sum_inversion(rows: str, keys: list[str]) -> str:
    return inversion(rows, keys, "(1 - p + p * cos(th * v))", "(p * sin(th * v))", "sum(v)")


def survival(rows: str, keys: list[str], kind: str = "MIN") -> str:
    k = "".join(f"{x}, " for x in keys)
    part = f"PARTITION BY {', '.join(keys)} " if keys else ""
    by = f"GROUP BY {', '.join(keys)}" if keys else ""
    return f"""WITH t AS ({rows}), g AS (SELECT {k}v, product(1 - p) AS a FROM t GROUP BY {k}v),
 c AS (SELECT {k}v, a, coalesce(product(a) OVER ({part}ORDER BY v {'ASC' if kind == 'MIN' else 'DESC'} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 1) AS b FROM g)
 SELECT {k}CAST(v AS BIGINT) AS val, b * (1 - a) AS prob FROM c UNION ALL SELECT {k}NULL AS val, product(1 - p) AS prob FROM t {by}"""


def values(rows: list[tuple], names: list[str]) -> str:
    def lit(x):
        return "NULL" if x is None else str(x).lower() if isinstance(x, bool) else f"'{x}'" if isinstance(x, str) else f"CAST({x} AS BIGINT)" if isinstance(x, int) else f"CAST({x!r} AS DOUBLE)"

    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) q({', '.join(names)})"
