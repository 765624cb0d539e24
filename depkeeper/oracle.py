"""SQL that states the same results by definition, for DuckDB on the same tables."""

from __future__ import annotations


def subset_sizes(relation: str, cols: list[str]) -> str:
    """CTEs up to ``sizes(mask, n)``: the number of groups of every set of columns, bit i for column i, in one CUBE."""
    m = len(cols)
    listed = ", ".join(cols)
    mask = " + ".join(f"(1 - ((g >> {m - 1 - i}) & 1)) * {1 << i}" for i in range(m))
    return f"""r AS ({relation}),
cubed AS (SELECT GROUPING_ID({listed}) AS g FROM r GROUP BY CUBE ({listed})),
sizes AS (SELECT CAST({mask} AS BIGINT) AS mask, count(*) AS n FROM cubed GROUP BY 1),
attrs AS (SELECT * FROM (VALUES {", ".join(f"({i}, {1 << i}, '{c}')" for i, c in enumerate(cols))}) t(i, b, name)),
candidates AS (SELECT x.mask AS lhs, a.i AS rhs, x.n = y.n AS valid FROM sizes x JOIN attrs a ON x.mask & a.b = 0 JOIN sizes y ON y.mask = x.mask + a.b)"""


def _rendered(cols: list[str], picked: str) -> str:
    names = ", ".join(f"CASE WHEN lhs & {1 << i} > 0 THEN '{c}' END" for i, c in enumerate(cols))
    return f"SELECT concat_ws(',', {names}) AS lhs, (SELECT name FROM attrs WHERE i = rhs) AS rhs, CAST(bit_count(lhs) AS INTEGER) AS arity FROM {picked}"


def minimal_fds(relation: str, cols: list[str]) -> str:
    """Valid, and no set of one column fewer is."""
    return f"""WITH {subset_sizes(relation, cols)},
picked AS (SELECT lhs, rhs FROM candidates c WHERE valid AND NOT EXISTS (
  SELECT 1 FROM attrs a JOIN candidates d ON d.rhs = c.rhs AND d.lhs = c.lhs - a.b AND d.valid WHERE c.lhs & a.b > 0))
{_rendered(cols, "picked")}"""


def maximal_non_fds(relation: str, cols: list[str]) -> str:
    """Failing, and no set of one column more does."""
    return f"""WITH {subset_sizes(relation, cols)},
picked AS (SELECT lhs, rhs FROM candidates c WHERE NOT valid AND NOT EXISTS (
  SELECT 1 FROM attrs a JOIN candidates d ON d.rhs = c.rhs AND d.lhs = c.lhs + a.b AND NOT d.valid WHERE c.lhs & a.b = 0))
{_rendered(cols, "picked")}"""


def over_time(relation: str, cols: list[str], order: str, share: int, p_ins: int, p_del: int, step: str = "ops", width: int | None = None) -> str:
    """CTEs up to ``after(b, columns)``: the relation after every ``step`` changes of a donor history over the whole table, in closed form.

    step: a number, or an expression of n0 and ops; point 0 is before any change.
    width: the columns of the relation, if those after ``cols`` are empty.
    """
    m = len(cols)
    cells = ", ".join(f"CASE WHEN u{a}.donor IS NULL THEN r.{c} ELSE d{a}.{c} END AS {c}" for a, c in enumerate(cols))
    joins = " ".join(f"LEFT JOIN last u{a} ON u{a}.b = p.b AND u{a}.k = r.i AND u{a}.attr = {a} LEFT JOIN base d{a} ON d{a}.i = u{a}.donor" for a in range(m))
    return f"""base AS (SELECT row_number() OVER (ORDER BY {order}) - 1 AS i, {", ".join(cols)} FROM ({relation}) q),
size AS (SELECT *, n0 // 2 AS half, 1000 * ((n - n0 + {p_ins - 1}) // {p_ins}) AS ops FROM (SELECT n, greatest(1, n * {share} // 1000) AS n0 FROM (SELECT count(*) AS n FROM base))),
points AS (SELECT b, least(ops, b * step) AS upto, n0, half FROM (SELECT unnest(range((ops + step - 1) // step + 1)) AS b, * FROM (SELECT *, {step} AS step FROM size))),
o AS (SELECT j, 389 * j % 1000 AS u, half + 7 * j % (n0 - half) AS k, j % {width or m} AS attr, (13 * j + 1) % n0 AS donor FROM (SELECT unnest(range(ops)) AS j, n0, half FROM size)),
reached AS (SELECT b, n0, count(*) FILTER (u < {p_ins}) AS ins, least(count(*) FILTER (u >= {p_ins} AND u < {p_ins + p_del}), half) AS del FROM points LEFT JOIN o ON j < upto GROUP BY b, n0, half),
last AS (SELECT b, k, attr, arg_max(donor, j) AS donor FROM points JOIN o ON j < upto WHERE u >= {p_ins + p_del} GROUP BY b, k, attr),
after AS (SELECT p.b, {cells} FROM reached p JOIN base r ON r.i >= p.del AND r.i < p.n0 + p.ins {joins})"""


def history_state(*args) -> str:
    """The relation after the whole history."""
    return f"WITH {over_time(*args)} SELECT {', '.join(args[1])} FROM after WHERE b = (SELECT max(b) FROM points)"


def fds_over_time(relation: str, cols: list[str], order: str, share: int, p_ins: int, p_del: int, step: str = "ops", maximal: bool = False, points: str = "true", width: int | None = None) -> str:
    """(b, lhs, rhs, arity): what holds minimally (or fails maximally) at each point, from one CUBE of all."""
    m, listed = len(cols), ", ".join(cols)
    mask = " + ".join(f"(1 - ((g >> {m - 1 - i}) & 1)) * {1 << i}" for i in range(m))
    names = ", ".join(f"CASE WHEN lhs & {1 << i} > 0 THEN '{c}' END" for i, c in enumerate(cols))
    nearer = "d.lhs = c.lhs + a.b AND NOT d.valid WHERE c.lhs & a.b = 0" if maximal else "d.lhs = c.lhs - a.b AND d.valid WHERE c.lhs & a.b > 0"
    return f"""WITH {over_time(relation, cols, order, share, p_ins, p_del, step, width)},
cubed AS (SELECT b, GROUPING_ID({listed}) AS g FROM after WHERE {points} GROUP BY b, CUBE ({listed})),
sizes AS (SELECT b, CAST({mask} AS BIGINT) AS mask, count(*) AS n FROM cubed GROUP BY 1, 2),
attrs AS (SELECT * FROM (VALUES {", ".join(f"({i}, {1 << i}, '{c}')" for i, c in enumerate(cols))}) t(i, b, name)),
candidates AS (SELECT x.b AS pt, x.mask AS lhs, a.i AS rhs, x.n = y.n AS valid FROM sizes x JOIN attrs a ON x.mask & a.b = 0 JOIN sizes y ON y.b = x.b AND y.mask = x.mask + a.b),
picked AS (SELECT pt, lhs, rhs FROM candidates c WHERE {"NOT valid" if maximal else "valid"} AND NOT EXISTS (
  SELECT 1 FROM attrs a JOIN candidates d ON d.pt = c.pt AND d.rhs = c.rhs AND {nearer}))
SELECT pt AS b, concat_ws(',', {names}) AS lhs, (SELECT name FROM attrs WHERE i = rhs) AS rhs, CAST(bit_count(lhs) AS INTEGER) AS arity FROM picked"""


def fds_after_history(*args, maximal: bool = False, width: int | None = None) -> str:
    """After the whole history."""
    return f"SELECT lhs, rhs, arity FROM ({fds_over_time(*args, maximal=maximal, points='b > 0', width=width)})"


def fds_before_history(*args) -> str:
    return f"SELECT lhs, rhs, arity FROM ({fds_over_time(*args, points='b = 0')})"


def timeline(*args, step: str) -> str:
    """(lhs, rhs, valid_from, valid_to, lifetime): runs of points at which a dependency was minimal and valid."""
    return f"""WITH s AS ({fds_over_time(*args, step)}), g AS (SELECT *, b - row_number() OVER (PARTITION BY lhs, rhs ORDER BY b) AS run FROM s)
SELECT lhs, rhs, min(b) AS valid_from, max(b) + 1 AS valid_to, count(*) AS lifetime FROM g GROUP BY lhs, rhs, run"""


def signalled(*args, step: int) -> str:
    """How many changes of dependencies are seen from point to point."""
    return f"""WITH s AS ({fds_over_time(*args, str(step))}), l AS (SELECT max(b) AS last FROM s)
SELECT CAST({step} AS INTEGER) AS batch_size, (SELECT count(*) FROM s x, l WHERE x.b < l.last AND NOT EXISTS (SELECT 1 FROM s y WHERE y.b = x.b + 1 AND y.lhs = x.lhs AND y.rhs = x.rhs))
  + (SELECT count(*) FROM s x WHERE x.b > 0 AND NOT EXISTS (SELECT 1 FROM s y WHERE y.b = x.b - 1 AND y.lhs = x.lhs AND y.rhs = x.rhs)) AS signalled"""
