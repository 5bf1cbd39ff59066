"""Hard instances: exactly-one satisfiability as a tree query with value comparisons on a tree database.

An instance is a list of clauses, each of three different variables; it is solvable if some assignment makes exactly one
variable of each clause true.  The database has, under one root, three choices for each clause (which variable is the
true one), and under each choice a node for each variable of the clause with value 1 or 0.  The query picks a choice for
each clause and a node for each of its variables, and asks equal values wherever two clauses share a variable.
"""

from __future__ import annotations

from itertools import product

from pyspark.sql import SparkSession

from .model import GraphDB
from .plans.query import PathQuery
from .sources.adapters import literal_db

Clauses = list[tuple[str, str, str]]

#: Small instances: names, clauses.
INSTANCES: dict[str, Clauses] = {
    "one clause": [("a", "b", "c")],
    "a shared pair": [("a", "b", "c"), ("a", "b", "d")],
    "a chain": [("a", "b", "c"), ("c", "d", "e"), ("e", "f", "a")],
    "all triples of four": [("a", "b", "c"), ("a", "b", "d"), ("a", "c", "d"), ("b", "c", "d")],
    "a star": [("a", "b", "c"), ("a", "d", "e"), ("b", "d", "f"), ("c", "e", "f")],
}


def solvable(clauses: Clauses) -> bool:
    """All assignments, one by one."""
    names = sorted({v for c in clauses for v in c})
    return any(all(sum(a[names.index(v)] for v in c) == 1 for c in clauses) for a in product((0, 1), repeat=len(names)))


def exactly_one(spark: SparkSession, clauses: Clauses) -> tuple[GraphDB, PathQuery]:
    edges, labels, values, node = [], [(0, "root")], {}, 0
    q = PathQuery().label("r", "root")
    holders: dict[str, list[str]] = {}
    for i, clause in enumerate(clauses):
        q = q.label(f"c{i}", f"clause:{i}").child("r", f"c{i}")
        for v in clause:
            q = q.label(f"c{i}_{v}", f"var:{v}").child(f"c{i}", f"c{i}_{v}")
            holders.setdefault(v, []).append(f"c{i}_{v}")
        for chosen in clause:
            node += 1
            choice = node
            edges.append((0, choice))
            labels.append((choice, f"clause:{i}"))
            for v in clause:
                node += 1
                edges.append((choice, node))
                labels.append((node, f"var:{v}"))
                values[node] = float(v == chosen)
    for same in holders.values():
        for a, b in zip(same, same[1:]):
            q = q.value(a, "=", b, "num")
    return literal_db(spark, edges, labels, kind="T", values=values), q
