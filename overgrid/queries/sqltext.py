"""Pieces of DuckDB SQL: families, cells, grids, brute-force cubes. They restate the definitions, not our plans."""

from __future__ import annotations

IND = ["CAST(l_quantity AS BIGINT)", "10 - CAST(round(l_discount * 100) AS BIGINT)", "CAST(round(l_tax * 100) AS BIGINT)",
       "CAST(round(l_extendedprice * 100) AS BIGINT)", "date_diff('day', DATE '1970-01-01', CAST(l_shipdate AS DATE)) % 97", "(l_partkey * 31 + l_suppkey) % 101"]
_C, _D, _T = IND[3], "CAST(round(l_discount * 100) AS BIGINT)", "CAST(round(l_tax * 100) AS BIGINT)"
COR = ["count(*)", "CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT)", f"CAST(sum({_C}) AS BIGINT)", f"CAST(sum({_C} * {_D}) AS BIGINT)",
       f"CAST(sum({_C} * {_T}) AS BIGINT)", "count(DISTINCT l_partkey)"]
KEY = "l_orderkey * 7919 + l_partkey * 104729 + l_suppkey * 31 + l_linenumber"


def family(name: str, n: int) -> str:
    if name == "IND":
        return f"SELECT {KEY} AS key, l_partkey, " + ", ".join(f"{v} AS v{i + 1}" for i, v in enumerate(IND[:n])) + " FROM lineitem"
    if name == "COR":
        return "SELECT l_orderkey AS key, " + ", ".join(f"{v} AS v{i + 1}" for i, v in enumerate(COR[:n])) + " FROM lineitem GROUP BY l_orderkey"
    pairs = [(r, s) for r in "ANR" for s in "FO"][:n]
    q = "CAST(l_quantity AS BIGINT)"
    return "SELECT l_partkey AS key, " + ", ".join(
        f"1000 * CAST(coalesce(sum({q}) FILTER (WHERE l_returnflag = '{r}' AND l_linestatus = '{s}'), 0) AS BIGINT) // CAST(sum({q}) AS BIGINT) AS v{i + 1}"
        for i, (r, s) in enumerate(pairs)) + " FROM lineitem GROUP BY l_partkey"


def ds(n: int, t: str = "") -> str:
    return ", ".join(f"{t}d{i}" for i in range(1, n + 1))


def cell_id(cards: list[int], t: str = "d", a: str = "") -> str:
    parts, stride = [], 1
    for i in reversed(range(len(cards))):
        parts.append(f"CAST({a}{t}{i + 1} - 1 AS BIGINT) * {stride}")
        stride *= cards[i]
    return "(" + " + ".join(parts) + ")"


def objects(name: str, n: int, card: int) -> str:
    """CTEs f (family), r (bounds), o (key and cells of objects)."""
    keep = "key, l_partkey" if name == "IND" else "key"
    return (f"f AS ({family(name, n)}), r AS (SELECT " + ", ".join(f"min(v{i}) AS a{i}, max(v{i}) AS b{i}" for i in range(1, n + 1)) + " FROM f), "
            f"o AS (SELECT {keep}, " + ", ".join(f"v{i}, CAST(1 + ((v{i} - a{i}) * {card}) // (b{i} - a{i} + 1) AS INTEGER) AS d{i}" for i in range(1, n + 1)) + " FROM f CROSS JOIN r)")


def grid(n: int, card: int, name: str = "g") -> str:
    tables = " CROSS JOIN ".join(f"(SELECT CAST(range AS INTEGER) AS d{i} FROM range(1, {card + 1}))" for i in range(1, n + 1))
    return f"{name} AS (SELECT {ds(n)}, {cell_id([card] * n)} AS cell_id FROM {tables})"


def cells(name: str, n: int, card: int) -> str:
    """objects, then c (occupied cells) and g (all cells)."""
    return objects(name, n, card) + f", c AS (SELECT {ds(n)}, {cell_id([card] * n)} AS cell_id, count(*) AS num FROM o GROUP BY {ds(n)}), " + grid(n, card)


def covers(n: int, a: str, b: str, x: str = "d", y: str = "d") -> str:
    return " AND ".join(f"{a}.{x}{i} <= {b}.{y}{i}" for i in range(1, n + 1))


def cube(n: int, side: str = "forward", name: str = "q", value: str = "num", src: str = "c") -> str:
    """All cells against all occupied cells."""
    inside = covers(n, "g", src) if side == "forward" else covers(n, src, "g")
    same = " AND ".join(f"g.d{i} = {src}.d{i}" for i in range(1, n + 1))
    return (f"{name} AS (SELECT {ds(n, 'g.')}, g.cell_id, CAST(coalesce(sum(CASE WHEN {same} THEN {src}.{value} END), 0) AS BIGINT) AS num, "
            f"CAST(coalesce(sum(CASE WHEN {inside} THEN {src}.{value} END), 0) AS BIGINT) AS dn FROM g CROSS JOIN {src} GROUP BY {ds(n, 'g.')}, g.cell_id)")


def h(key: str, salt: int) -> str:
    return f"((({key}) * 48271 + {salt}) % 2147483647)"


def planes(n: int, card: int, count: int, salt: int = 3, name: str = "p") -> str:
    w = ", ".join(f"CAST({h('range', salt + 17 * i)} % 1009 % 3 + 1 AS INTEGER) AS w{i + 1}" for i in range(n))
    total, top = " + ".join(f"w{i}" for i in range(1, n + 1)), " + ".join(f"w{i} * {card}" for i in range(1, n + 1))
    return f"w AS (SELECT range AS qid, {w} FROM range({count})), {name} AS (SELECT *, CAST(({total}) + {h('qid', salt + 5)} % 10007 % (({top}) - ({total}) + 1) AS INTEGER) AS rhs FROM w)"


def planes_through(n: int, salt: int = 3, name: str = "p") -> str:
    """Planes through the points of CTE s."""
    w = ", ".join(f"CAST({h('qid', salt + 17 * i)} % 1009 % 3 + 1 AS INTEGER) AS w{i + 1}" for i in range(n))
    ws = ", ".join(f"w{i}" for i in range(1, n + 1))
    return f"{name} AS (SELECT qid, {ws}, {value(n, p='')} AS rhs FROM (SELECT *, {w} FROM s))"


def value(n: int, t: str = "d", p: str = "p.") -> str:
    return " + ".join(f"{p}w{i} * {t}{i}" for i in range(1, n + 1))


def points(n: int, count: int, salt: int = 5, name: str = "s") -> str:
    full = (1 << n) - 1
    return (f"{name} AS (SELECT key AS qid, {ds(n)}, CAST({h('key', salt + 1)} % 10007 % {full} + 1 AS INTEGER) AS mask FROM "
            f"(SELECT key, {ds(n)}, {h('key', salt)} AS h FROM o ORDER BY h, {ds(n)} LIMIT {count}))")


def groups(n: int, count: int, each: int, salt: int = 9) -> str:
    """CTE t(qid, side, d1..dN)."""
    return (f"br AS (SELECT p_brand, row_number() OVER (ORDER BY p_brand) - 1 AS b FROM (SELECT DISTINCT p_brand FROM part)), "
            f"pick AS (SELECT b, {ds(n)} FROM (SELECT br.b, {ds(n, 'o.')}, row_number() OVER (PARTITION BY br.b ORDER BY {h('o.key', salt)}, {ds(n, 'o.')}) AS rn "
            f"FROM o JOIN part ON p_partkey = l_partkey JOIN br ON br.p_brand = part.p_brand) WHERE rn <= {each}), "
            f"ask AS (SELECT range AS qid, range % 25 AS ba, (range % 25 + 1 + range * 7 % 24) % 25 AS bb FROM range({count})), "
            f"t AS (SELECT qid, 'A' AS side, {ds(n)} FROM ask JOIN pick ON b = ba UNION ALL SELECT qid, 'B' AS side, {ds(n)} FROM ask JOIN pick ON b = bb)")


def boxes2(card: int) -> str:
    """Maximal boxes of a two-dimensional cube q, second dimension merged first: CTE k(class_id, u1, u2, l1, l2, dn)."""
    return (f"b1 AS (SELECT d1, d2, dn, sum(brk) OVER (PARTITION BY d1 ORDER BY d2 ROWS UNBOUNDED PRECEDING) AS isl FROM (SELECT *, CASE WHEN lag(dn) OVER (PARTITION BY d1 ORDER BY d2) = dn THEN 0 ELSE 1 END AS brk FROM q)), "
            f"b2 AS (SELECT d1, min(d2) AS u2, max(d2) AS l2, any_value(dn) AS dn FROM b1 GROUP BY d1, isl), "
            f"b3 AS (SELECT *, sum(brk) OVER (PARTITION BY u2 ORDER BY d1 ROWS UNBOUNDED PRECEDING) AS isl FROM (SELECT *, CASE WHEN lag(dn) OVER (PARTITION BY u2 ORDER BY d1) = dn AND lag(l2) OVER (PARTITION BY u2 ORDER BY d1) = l2 AND lag(d1) OVER (PARTITION BY u2 ORDER BY d1) + 1 = d1 THEN 0 ELSE 1 END AS brk FROM b2)), "
            f"k AS (SELECT CAST(min(d1) - 1 AS BIGINT) * {card} + u2 - 1 AS class_id, min(d1) AS u1, u2, max(d1) AS l1, any_value(l2) AS l2, any_value(dn) AS dn FROM b3 GROUP BY u2, isl)")


def tree(n: int = 2) -> str:
    """CTE e(class_id, parent_id) over k."""
    above = " AND ".join(f"m.u{i} <= n.u{i}" for i in range(1, n + 1))
    return f"e AS (SELECT n.class_id, max(m.class_id) AS parent_id FROM k n LEFT JOIN k m ON {above} AND m.class_id < n.class_id GROUP BY n.class_id)"


def boxes(n: int, card: int, merge: str = "box", src: str = "q", name: str = "k") -> str:
    """Merged boxes of a cube, last dimension first: CTE k(class_id, u1..uN, l1..lN, dn), by one pass of gaps and
    islands a dimension. ``sweep`` merges only where all later coordinates of the upper corner are 1."""
    ids = range(1, n + 1)
    out = [f"{name}{n} AS (SELECT dn, " + ", ".join(f"d{i} AS u{i}, d{i} AS l{i}" for i in ids) + f" FROM {src})"]
    for d in reversed(ids):
        others = [i for i in ids if i != d]
        win = ("PARTITION BY " + ", ".join(f"u{i}" for i in others) if others else "") + f" ORDER BY u{d}"
        tests = [f"lag(dn) OVER ({win}) = dn", f"lag(l{d}) OVER ({win}) + 1 = u{d}", *[f"lag(l{i}) OVER ({win}) = l{i}" for i in others]]
        if merge == "sweep":
            tests += [f"u{i} = 1" for i in ids if i > d]
        keep = "".join(f", u{i}, any_value(l{i}) AS l{i}" for i in others)
        by = "".join(f", u{i}" for i in others)
        out += [f"{name}b{d} AS (SELECT *, CASE WHEN {' AND '.join(tests)} THEN 0 ELSE 1 END AS brk FROM {name}{d})",
                f"{name}i{d} AS (SELECT *, sum(brk) OVER ({win} ROWS UNBOUNDED PRECEDING) AS isl FROM {name}b{d})",
                f"{name}{d - 1} AS (SELECT any_value(dn) AS dn, min(u{d}) AS u{d}, max(l{d}) AS l{d}{keep} FROM {name}i{d} GROUP BY isl{by})"]
    corners = ", ".join([*[f"u{i}" for i in ids], *[f"l{i}" for i in ids]])
    return ", ".join(out) + f", {name} AS (SELECT {cell_id([card] * n, 'u')} AS class_id, {corners}, dn FROM {name}0)"
