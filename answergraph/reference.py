"""Small, driver-only references in plain Python: record-at-a-time walks and brute force.  For tests and visit counts."""

from __future__ import annotations

from itertools import product

from .plans.query import PathQuery


class LocalDB:
    """A database of Python sets."""

    def __init__(self, edges: list[tuple], labels: list[tuple[int, str]], nodes=(), values: dict | None = None):
        self.edges = {(e[0], e[1], e[2] if len(e) > 2 else "e") for e in edges}
        self.labels = set(labels)
        self.nodes = set(nodes) | {n for e in self.edges for n in e[:2]} | {n for n, _ in labels}
        self.values = values or {}
        self.below: dict = {}
        for a, b, f in self.edges:
            self.below.setdefault(a, []).append((b, f))
        #: First and last preorder number of each node of ordered trees; siblings stand in the order of their edges.
        self.spans: dict[int, tuple[int, int]] = {}

    def number(self, edges: list[tuple]) -> LocalDB:
        after: dict = {}
        for a, b, *_ in edges:
            after.setdefault(a, []).append(b)
        count = 0

        def visit(node):
            nonlocal count
            first, count = count, count + 1
            for b in after.get(node, ()):
                visit(b)
            self.spans[node] = first, count - 1

        for root in sorted(self.nodes - {b for _, b, *_ in edges}):
            visit(root)
        return self

    def related(self, edge) -> set[tuple[int, int]]:
        """All pairs that meet an edge constraint."""
        if edge.kind in ("child", "feature"):
            return {(a, b) for a, b, f in self.edges if edge.kind == "child" or f == edge.arg}
        nfa, out = edge.nfa(), set()
        for start in self.nodes:
            seen, todo = {(start, 0)}, [(start, 0)]
            while todo:
                node, state = todo.pop()
                for nxt, f in self.below.get(node, ()):
                    for a, want, b in nfa.transitions:
                        if a == state and want in (None, f) and (nxt, b) not in seen:
                            seen.add((nxt, b))
                            todo.append((nxt, b))
            out |= {(start, n) for n, s in seen if s in nfa.accept}
        return out


def fits(db: LocalDB, q: PathQuery, var: str, node: int) -> bool:
    return all((node, label) in db.labels for label in q.labels_of(var))


def brute_answers(db: LocalDB, q: PathQuery) -> list[dict[str, int]]:
    """The definition: every mapping of the variables that meets all constraints."""
    slots = [[n for n in sorted(db.nodes) if fits(db, q, v, n)] for v in q.vars]
    pairs = [(e.x, e.y, db.related(e)) for e in q.edges]
    tests = {"=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b}
    out = []
    for nodes in product(*slots):
        m = dict(zip(q.vars, nodes))
        valued = all(m[x] in db.values and m[y] in db.values and tests[op](db.values[m[x]], db.values[m[y]]) for x, op, y, _ in q.values)
        if valued and all((m[x], m[y]) in p for x, y, p in pairs) and all(db.spans[m[a]][1] < db.spans[m[b]][0] for a, b in q.orders):
            out.append(m)
    return out


def brute_graph(db: LocalDB, q: PathQuery) -> tuple[dict[str, set], dict[tuple[str, str], set]]:
    answers = brute_answers(db, q)
    return {v: {m[v] for m in answers} for v in q.vars}, {(e.x, e.y): {(m[e.x], m[e.y]) for m in answers} for e in q.with_value_edges().edges}


def walk_sequence(db: LocalDB, q: PathQuery, memo: bool = True) -> tuple[dict, dict, int]:
    """A sequence query node by node, from the leaf up; with `memo` each (variable, node) is looked at once.

    Gives slots, links and the number of visits (at most variables times nodes with the memo).
    """
    above = {e.y: e for e in q.edges}
    leaf = next(v for v in q.vars if v not in {e.x for e in q.edges})
    ends = {e.y: {} for e in q.edges}
    for e in q.edges:
        for a, b in db.related(e):
            ends[e.y].setdefault(b, []).append(a)
    links: dict = {(e.x, e.y): set() for e in q.edges}
    verdict: dict = {}
    visits = 0

    def legal(var: str, node: int) -> bool:
        nonlocal visits
        if memo and (var, node) in verdict:
            return verdict[var, node]
        visits += 1
        good = fits(db, q, var, node)
        if good and var in above:
            parents = [p for p in ends[var].get(node, ()) if legal(above[var].x, p)]
            good = bool(parents)
        verdict[var, node] = good
        return good

    for node in sorted(db.nodes):
        if legal(leaf, node):  # only what lies on the way up from a legal leaf has answers below it
            todo = [(leaf, node)]
            while todo:
                v, n = todo.pop()
                if v in above:
                    for p in ends[v].get(n, ()):
                        if verdict.get((above[v].x, p)) and (p, n) not in links[above[v].x, v]:
                            links[above[v].x, v].add((p, n))
                            todo.append((above[v].x, p))
    slots = {v: set() for v in q.vars}
    for (x, y), found in links.items():
        slots[x] |= {a for a, _ in found}
        slots[y] |= {b for _, b in found}
    if len(q.vars) == 1:
        slots[leaf] = {n for n in db.nodes if legal(leaf, n)}
    return slots, links, visits
