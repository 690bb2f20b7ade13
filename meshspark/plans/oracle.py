"""SQL for DuckDB that answers the registered queries from the same tables, by brute force over the derived mesh."""

from __future__ import annotations

from meshspark.functions.geom import CORNERS, contains_sql, hits_box_sql, mbr_hits_sql, orient_sql, within_box_sql
from meshspark.functions.snip import bits_sql
from meshspark.functions.curve import morton_sql
from meshspark.sources.sqltext import boxes_sql, mesh_ctes, points_sql, slabs_sql, with_mesh

D = "duckdb"
FACES = ("faces", " UNION ALL ".join(f"SELECT elem_id, {s} AS slot, least({a}) AS f0, {'+'.join(b)}-least({a})-greatest({a}) AS f1, greatest({a}) AS f2 FROM elements" for s in range(4) for b in [[f"n{k}" for k in range(4) if k != s]] for a in [", ".join(b)]))
NBRS = ("nbrs", "SELECT a.elem_id, a.slot, b.elem_id AS nbr FROM faces a LEFT JOIN faces b ON a.f0 = b.f0 AND a.f1 = b.f1 AND a.f2 = b.f2 AND a.elem_id <> b.elem_id")
ADJ = ("adj", "SELECT elem_id, " + ", ".join(f"max(CASE WHEN slot = {s} THEN nbr END) AS a{s}" for s in range(4)) + " FROM nbrs GROUP BY elem_id")


def hilbert_ctes(source: str, ident: str, x: str, y: str, z: str, name: str = "hkeys") -> list[tuple[str, str]]:
    """Keys by recursion on the bit, the last Gray steps in closed form."""
    first = f"SELECT b, {ident}, y, z, low, x # (CASE WHEN (x >> b) & 1 = 1 THEN low ELSE 0 END) AS x FROM (SELECT *, (CAST(1 AS BIGINT) << b) - 1 AS low FROM {name}_r WHERE b > 0) q0"
    step = lambda c, src: f"SELECT b, {ident}, low, {'z' if c == 'y' else 'y'}, x # (CASE WHEN ({c} >> b) & 1 = 1 THEN low ELSE (x # {c}) & low END) AS x, {c} # (CASE WHEN ({c} >> b) & 1 = 1 THEN 0 ELSE (x # {c}) & low END) AS {c} FROM ({src}) q{c}"
    body = step("z", step("y", first.replace("# (", "xor_ (")))
    sql = f"SELECT CAST(17 AS INT) AS b, {ident}, CAST({x} AS BIGINT) AS x, CAST({y} AS BIGINT) AS y, CAST({z} AS BIGINT) AS z FROM {source} UNION ALL SELECT CAST(b - 1 AS INT), {ident}, x, y, z FROM ({body}) s"
    sql = _xor(sql)
    gray = f"SELECT {ident}, x, xor(x, y) AS y, xor(xor(x, y), z) AS z FROM {name}_r WHERE b = 0"
    turn = "z >> 1"
    for k in range(2, 18):
        turn = f"xor({turn}, z >> {k})"
    turned = f"SELECT {ident}, xor(x, t) AS x, xor(y, t) AS y, xor(z, t) AS z FROM (SELECT *, {turn} AS t FROM ({gray}) g) h"
    key = " + ".join(f"(((x >> {b}) & 1) << {3 * b + 2}) + (((y >> {b}) & 1) << {3 * b + 1}) + (((z >> {b}) & 1) << {3 * b})" for b in range(18))
    return [(f"{name}_r", sql), (name, f"SELECT {ident}, {key} AS key FROM ({turned}) k")]


def _xor(sql: str) -> str:
    """a # (b) and a xor_ (b), for names a, as xor(a, (b))."""
    import re

    while m := re.search(r"\b([xyz]) (?:#|xor_) \(", sql):
        depth, at = 1, m.end()
        while depth:
            depth += {"(": 1, ")": -1}.get(sql[at], 0)
            at += 1
        sql = sql[: m.start()] + f"xor({m[1]}, ({sql[m.end() : at - 1]}))" + sql[at:]
    return re.sub(r"\(x # ([yz])\)", r"xor(x, \1)", sql)


CENTER = [f"{c}0+{c}1+{c}2+{c}3" for c in "xyz"]
KEYS = hilbert_ctes("corners", "elem_id", *CENTER)
ORDER = [*KEYS, ("placed", "SELECT *, row_number() OVER (ORDER BY key, elem_id) - 1 AS pos FROM hkeys JOIN corners USING (elem_id)")]


def sql(mesh: str, body: str, *more: tuple[str, str]) -> str:
    out = with_mesh(mesh, D, body, list(more))
    return out.replace("WITH ", "WITH RECURSIVE ", 1) if any(n.endswith("_r") for n, _ in more) else out


def located(mesh: str, upto: int = 100, how: str = "min") -> str:
    pts = ("pts", points_sql(D, upto))
    body = f"SELECT qid, {'min(elem_id) AS elem_id' if how == 'min' else 'elem_id'} FROM corners, pts WHERE {contains_sql()}" + (" GROUP BY qid" if how == "min" else "")
    return sql(mesh, body, pts)


def ranged(mesh: str, side: int, upto: int = 100, extra: str = "TRUE") -> str:
    return sql(mesh, f"SELECT qid, elem_id FROM (SELECT * FROM corners, boxes WHERE {mbr_hits_sql()}) p WHERE {hits_box_sql()} AND {extra}", ("boxes", boxes_sql(D, side, upto)))


def union(parts: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({p}) u{i}" for i, p in enumerate(parts))
