"""Registered queries and, where SQL can express them, their oracles."""

from __future__ import annotations

Q: dict = {}
O: dict[str, str] = {}


def entry(name: str, oracle: str | None = None):
    def add(f):
        if name in Q:
            raise ValueError(f"{name} is registered twice")
        Q[name] = f
        if oracle:
            O[name] = oracle
        return f

    return add


def values(columns: str, rows: list[tuple]) -> str:
    """SQL for a few literal rows; the first one's Python types are the columns'."""
    def shown(x) -> str:
        return "true" if x is True else "false" if x is False else "'" + x.replace("'", "''") + "'" if isinstance(x, str) else f"CAST({x} AS BIGINT)" if isinstance(x, int) else f"CAST({x} AS DOUBLE)"

    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(shown, r)) + ')' for r in rows)}) AS t({columns})"
