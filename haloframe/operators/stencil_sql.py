"""DuckDB SQL of a neighbourhood function: left joins on shifted coordinates, the expression text on top."""

from __future__ import annotations

from collections.abc import Callable

from haloframe.neighborhood import discover, to_sql
from haloframe.sources.tables import SQL


def array_sql(name: str) -> str:
    return SQL[name][0]


def stencil_sql(array: str, fn: Callable, boundary="null", where: str = "", out: str = "value", source: str | None = None, meta=None) -> str:
    sql, dims, attrs = SQL[array] if source is None else (source, *meta)
    access = discover(fn, len(dims), attrs, out)
    joins, alias = [], {}
    mapped = boundary if isinstance(boundary, str) else "null"
    for k, o in enumerate(access.offsets):
        if not any(o):
            alias[o] = "a"
            continue
        alias[o] = f"n{k}"
        conds = []
        for d, s in zip(dims, o):
            t, n = f"(a.{d} + {s})" if s else f"a.{d}", f"(SELECT max({d}) + 1 FROM c)"
            if s and mapped == "clamp":
                t = f"least(greatest({t}, 0), {n} - 1)"
            elif s and mapped == "periodic":
                t = f"((({t}) % {n} + {n}) % {n})"
            elif s and mapped == "reflect":
                t = f"(CASE WHEN {t} < 0 THEN -{t} WHEN {t} > {n} - 1 THEN 2 * ({n} - 1) - {t} ELSE {t} END)"
            conds.append(f"n{k}.{d} = {t}")
        joins.append(f"LEFT JOIN c n{k} ON {' AND '.join(conds)}")

    def cell(o, a):
        return f"CAST({alias[o]}.{a} AS DOUBLE)"

    columns = ", ".join(f"{to_sql(n, cell, boundary == 'shrink')} AS {k}" for k, n in access.outputs.items())
    skip = ""
    if boundary == "skip":
        conds = [f"a.{d} >= {lo} AND a.{d} < (SELECT max({d}) + 1 FROM c) - {hi}" for d, lo, hi in zip(dims, access.halo.lo, access.halo.hi) if lo or hi]
        skip = " WHERE " + " AND ".join(conds) if conds else ""
    if where:
        skip = f"{skip} AND {where}" if skip else f" WHERE {where}"
    return f"WITH c AS MATERIALIZED ({sql}) SELECT {', '.join(f'a.{d}' for d in dims)}, {columns} FROM c a {' '.join(joins)}{skip}"
