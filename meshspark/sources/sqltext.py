"""SQL text of the derived data: meshes, query sets and features, for Spark and for DuckDB alike.

Everything is integer arithmetic on the given tables, so both engines derive the same rows. The only differences are
the names of integer division and of the row generator.
"""

from __future__ import annotations

from dataclasses import dataclass

#: Coordinates are 0 to SIDE.
SIDE = 65535
DIV = {"spark": "div", "duckdb": "//"}


def series(dialect: str, low: str, high: str, cols: str, source: str, name: str = "i") -> str:
    make = f"explode(sequence(CAST({low} AS BIGINT), CAST({high} AS BIGINT)))" if dialect == "spark" else f"unnest(generate_series(CAST({low} AS BIGINT), CAST({high} AS BIGINT)))"
    return f"SELECT {make} AS {name}{', ' + cols if cols else ''} FROM {source}"


def days(dialect: str, col: str) -> str:
    return f"datediff(CAST({col} AS DATE), DATE'1970-01-01')" if dialect == "spark" else f"date_diff('day', DATE '1970-01-01', CAST({col} AS DATE))"


def micros(dialect: str, col: str) -> str:
    return f"unix_micros(CAST({col} AS TIMESTAMP))" if dialect == "spark" else f"epoch_us({col})"


def item(dialect: str, col: str, i: int) -> str:
    return f"{col}[{i if dialect == 'spark' else i + 1}]"


@dataclass(frozen=True)
class MeshSpec:
    """How a mesh comes from a table: three axes, elements per row, grading in eighths, jitter, depth cut, elements left out."""

    table: str
    axes: tuple[str, str, str]
    over: int = 1
    grade: int = 0
    jitter: bool = False
    depth: bool = False
    labels: bool = False
    keep: str = "TRUE"


_LINES = ("CAST(round(l_quantity*100) AS BIGINT)", "CAST(round(l_extendedprice*100) AS BIGINT)", "days:l_shipdate")
# the centre of an element times four, in the units of the coordinates
_C = {a: f"({a}0+{a}1+{a}2+{a}3)" for a in "xyz"}
_MID = lambda a, lo, hi: f"({_C[a]}*8 > {4 * lo * SIDE} AND {_C[a]}*8 < {4 * hi * SIDE})"
SPECS = {
    "m_uniform": MeshSpec("lineitem", _LINES),
    "m_graded": MeshSpec("events", ("micros:ts", "user_id", "CAST(round(value*100) AS BIGINT)"), grade=7, jitter=True),
    "m_dense": MeshSpec("embeddings", ("vec:0", "vec:1", "vec:2"), over=64, grade=7, jitter=True),
    "m_small": MeshSpec("part", ("p_partkey", "p_size", "CAST(round(p_retailprice*100) AS BIGINT)"), over=8, grade=2, jitter=True, labels=True),
    "m_ground": MeshSpec("orders", ("o_custkey", "days:o_orderdate", "CAST(round(o_totalprice*100) AS BIGINT)"), grade=4, jitter=True, depth=True),
    "m_hole": MeshSpec("lineitem", _LINES, keep=f"NOT ({_MID('x', 3, 5)} AND {_MID('y', 3, 5)} AND {_MID('z', 3, 5)})"),
    "m_notch": MeshSpec("lineitem", _LINES, keep=f"NOT ({_MID('x', 3, 5)} AND {_C['z']} > {SIDE})"),
}
# The six ways along the edges of a cell from its first to its last corner; odd ones have two corners swapped.
_PATHS = [((1, 0, 0), (1, 1, 0)), ((1, 0, 1), (1, 0, 0)), ((1, 1, 0), (0, 1, 0)), ((0, 1, 0), (0, 1, 1)), ((0, 0, 1), (1, 0, 1)), ((0, 1, 1), (0, 0, 1))]


def _axis(dialect: str, text: str) -> str:
    kind, _, col = text.partition(":")
    if kind == "days":
        text = days(dialect, col)
    elif kind == "micros":
        text = micros(dialect, col)
    elif kind == "vec":
        text = f"round(CAST({item(dialect, 'embedding', int(col))} AS DOUBLE)*1000000)"
    return f"CAST({text} AS BIGINT)"


def mesh_ctes(name: str, dialect: str) -> list[tuple[str, str]]:
    """(name, query) of the CTEs up to `nodes`, `elements` and `corners`."""
    s, div = SPECS[name], DIV[dialect]
    out = [("raw", f"SELECT {', '.join(f'{_axis(dialect, a)} AS {c}' for a, c in zip(s.axes, 'xyz'))} FROM {s.table}")]
    out.append(("ends", "SELECT " + ", ".join(f"min({c}) AS {c}l, greatest(max({c})-min({c}), 1) AS {c}w" for c in "xyz") + ", count(*) AS cnt FROM raw"))
    out.append(("size", f"SELECT max(n) AS n, max(cnt) AS cnt FROM ({series(dialect, '1', '4000', 'cnt', 'ends', 'n')}) t WHERE 6*n*n*n <= {s.over}*cnt"))
    for c in "xyz":
        depth = s.depth and c == "z"
        # the value at a rank, from counts of at most SIDE + 1 values
        out.append((f"hist{c}", f"SELECT v, sum(m) OVER (ORDER BY v) AS upto FROM (SELECT ({c}-{c}l)*{SIDE} {div} {c}w AS v, count(*) AS m FROM raw, ends GROUP BY 1) t"))
        out.append((f"i{c}", series(dialect, "0", "n", "n, cnt", "size")))
        even = f"(i*{SIDE} {div} n)"
        if depth:
            out.append((f"brk{c}", f"SELECT i, CAST({SIDE}*i*i {div} (n*n) AS BIGINT) AS b FROM i{c}"))
        elif s.grade:
            out.append((f"brk{c}", f"SELECT k.i, CAST(({8 - s.grade}*(k.i*{SIDE} {div} k.n) + {s.grade}*min(h.v)) {div} 8 AS BIGINT) AS b FROM i{c} k JOIN hist{c} h ON h.upto >= 1 + k.i*(k.cnt-1) {div} k.n GROUP BY k.i, k.n"))
        else:
            out.append((f"brk{c}", f"SELECT i, CAST({even} AS BIGINT) AS b FROM i{c}"))
        out.append((f"g{c}", f"SELECT i, b, least(coalesce(b - lag(b) OVER (ORDER BY i), 0), coalesce(lead(b) OVER (ORDER BY i) - b, 0)) AS gap FROM brk{c}"))
    ident = "(gx.i*(n+1)+gy.i)*(n+1)+gz.i"

    def at(c: str, k: int) -> str:
        if not s.jitter:
            return f"g{c}.b"
        draw = f"((((({ident})+{k}*7919)*1103515245+12345) % 2147483648) % 2001 - 1000)"
        return f"g{c}.b + CASE WHEN gx.gap > 0 AND gy.gap > 0 AND gz.gap > 0 THEN sign({draw})*(abs({draw})*g{c}.gap*15 {div} 100000) ELSE 0 END"

    label = "CASE " + " ".join(f"WHEN g{c}.i = {v} THEN {k}" for k, (c, v) in enumerate([("x", "0"), ("x", "n"), ("y", "0"), ("y", "n"), ("z", "0"), ("z", "n")], 1))
    if s.labels:
        half = lambda a, b: f"(CASE WHEN 2*g{a}.i >= n THEN 2 ELSE 0 END + CASE WHEN 2*g{b}.i >= n THEN 1 ELSE 0 END)"
        label += f" WHEN gx.i = n {div} 3 THEN 7+{half('y', 'z')} WHEN gx.i = 2*n {div} 3 THEN 11+{half('y', 'z')} WHEN gz.i = n {div} 3 THEN 15+{half('x', 'y')} WHEN gz.i = 2*n {div} 3 THEN 19+{half('x', 'y')}"
    out.append(("nodes", f"SELECT CAST({ident} AS BIGINT) AS node_id, CAST({at('x', 0)} AS BIGINT) AS x, CAST({at('y', 1)} AS BIGINT) AS y, CAST({at('z', 2)} AS BIGINT) AS z, CAST({label} ELSE 0 END AS INT) AS boundary FROM gx, gy, gz, size"))
    corner = lambda d: f"((a.i+{d[0]})*(n+1)+b.i+{d[1]})*(n+1)+c.i+{d[2]}"
    cells = " UNION ALL ".join(f"SELECT ((a.i*n+b.i)*n+c.i)*6+{p} AS raw, 6*n*n*n AS total, {corner((0, 0, 0))} AS n0, {corner(d)} AS n1, {corner(e)} AS n2, {corner((1, 1, 1))} AS n3 FROM ix a, iy b, iz c WHERE a.i < a.n AND b.i < b.n AND c.i < c.n".replace("a.i*n", "a.i*a.n").replace("+b.i)*n+", "+b.i)*a.n+").replace("6*n*n*n", "6*a.n*a.n*a.n").replace("(n+1)", "(a.n+1)") for p, (d, e) in enumerate(_PATHS))
    out.append(("tets", f"SELECT CAST((raw*1000003+12345) % total AS BIGINT) AS elem_id, n0, n1, n2, n3 FROM ({cells}) t"))
    coords = ", ".join(f"v{k}.{c} AS {c}{k}" for k in range(4) for c in "xyz")
    joins = " ".join(f"JOIN nodes v{k} ON v{k}.node_id = e.n{k}" for k in range(4))
    out.append(("corners", f"SELECT * FROM (SELECT e.elem_id, e.n0, e.n1, e.n2, e.n3, {coords} FROM tets e {joins}) t WHERE {s.keep}"))
    out.append(("elements", "SELECT elem_id, n0, n1, n2, n3 FROM corners"))
    return out


def with_mesh(name: str, dialect: str, body: str, more: list[tuple[str, str]] = ()) -> str:
    once = lambda n: " MATERIALIZED" if dialect == "duckdb" and not n.endswith("_r") else ""
    return "WITH " + ",\n".join(f"{n} AS{once(n)} ({q})" for n, q in [*mesh_ctes(name, dialect), *more]) + "\n" + body


def points_sql(dialect: str, upto: int) -> str:
    """Uniform points: three linear congruential streams of the order key."""
    draw = lambda k: f"CAST((((o_orderkey*{k}+12345)*1103515245+12345) % 2147483648) {DIV[dialect]} 32768 AS BIGINT)"
    return f"SELECT o_orderkey AS qid, {draw(7919)} AS px, {draw(104729)} AS py, {draw(1299709)} AS pz FROM (SELECT DISTINCT o_orderkey FROM orders WHERE o_orderkey < {upto}) t"


def all_points_sql(dialect: str) -> str:
    """points_sql over all orders; every stream is reduced before it is multiplied, so that no order key overflows it."""
    draw = lambda k: f"CAST((((o_orderkey*{k}+12345) % 2147483648 * 1103515245+12345) % 2147483648) {DIV[dialect]} 32768 AS BIGINT)"
    return f"SELECT o_orderkey AS qid, {draw(7919)} AS px, {draw(104729)} AS py, {draw(1299709)} AS pz FROM (SELECT DISTINCT CAST(o_orderkey AS BIGINT) AS o_orderkey FROM orders) t"


def boxes_sql(dialect: str, side: int, upto: int) -> str:
    low = lambda c: f"(p{c}*{SIDE - side} {DIV[dialect]} 65536)"
    return f"SELECT qid, {', '.join(f'{low(c)} AS {c}lo' for c in 'xyz')}, {', '.join(f'{low(c)}+{side} AS {c}hi' for c in 'xyz')} FROM ({points_sql(dialect, upto)}) t"


#: Sides of boxes: 1, 5 and 10 per cent of the extent, and the same shares by volume.
EXTENT_SIDES = {1: 655, 5: 3276, 10: 6553}
VOLUME_SIDES = {1: 14119, 5: 24143, 10: 30418}


def slabs_sql(dialect: str) -> str:
    low = f"(((fid*7919+12345)*1103515245+12345) % 2147483648) {DIV[dialect]} 32768 * {SIDE - 655} {DIV[dialect]} 65536"
    ids = series(dialect, "1", "10", "", "(SELECT 1 AS one) o", "fid")
    return f"SELECT fid AS qid, CAST(0 AS BIGINT) AS xlo, CAST(0 AS BIGINT) AS ylo, CAST({low} AS BIGINT) AS zlo, CAST({SIDE} AS BIGINT) AS xhi, CAST({SIDE} AS BIGINT) AS yhi, CAST({low} AS BIGINT)+655 AS zhi FROM ({ids}) t"
