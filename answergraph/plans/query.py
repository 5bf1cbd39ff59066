"""Path queries: variables, labelling constraints, edge constraints and their extensions, as immutable values."""

from __future__ import annotations

import re
from dataclasses import dataclass, replace

from .pathregex import Nfa, compile_path


def wraps(text: str) -> bool:
    """Whether the first parenthesis is closed by the last character, so that the two enclose all of the text."""
    depth = 0
    for i, c in enumerate(text):
        depth += (c == "(") - (c == ")")
        if not depth:
            return i == len(text) - 1 and i > 1
    return False


@dataclass(frozen=True)
class Edge:
    """x reaches y by `kind`: child, feature, descendant, path or value; `arg` is the feature, the path expression, or the
    comparison and the attribute ("<= num")."""

    x: str
    y: str
    kind: str
    arg: str | None = None

    def as_path(self) -> str:
        """The same constraint as a regular path."""
        return {"child": "_", "feature": self.arg, "descendant": "_+", "path": self.arg}[self.kind]

    def nfa(self) -> Nfa:
        return compile_path(self.as_path())

    def simplified(self) -> Edge:
        """A path that is a plain child, feature or descendant constraint becomes one: those have cheaper axes."""
        if self.kind != "path":
            return self
        text = self.arg.strip()
        while text.startswith("(") and wraps(text):
            text = text[1:-1].strip()
        if text == "_":
            return replace(self, kind="child", arg=None)
        if re.fullmatch(r"[A-Za-z_][\w-]*", text):
            return replace(self, kind="feature", arg=text)
        if re.sub(r"\s", "", text) in ("_+", "_._*", "_*._"):
            return replace(self, kind="descendant", arg=None)
        return replace(self, arg=text)


@dataclass(frozen=True)
class PathQuery:
    vars: tuple[str, ...] = ()
    labels: tuple[tuple[str, str], ...] = ()
    texts: tuple[tuple[str, str], ...] = ()
    edges: tuple[Edge, ...] = ()
    values: tuple[tuple[str, str, str, str], ...] = ()
    orders: tuple[tuple[str, str], ...] = ()
    hidden: frozenset[str] = frozenset()

    def var(self, *names: str) -> PathQuery:
        return replace(self, vars=self.vars + tuple(n for n in dict.fromkeys(names) if n not in self.vars))

    def label(self, var: str, *labels: str) -> PathQuery:
        q = self.var(var)
        return replace(q, labels=q.labels + tuple((var, x) for x in labels))

    def contains(self, var: str, text: str) -> PathQuery:
        """The node's attribute `text` holds the string."""
        q = self.var(var)
        return replace(q, texts=q.texts + ((var, text),))

    def edge(self, x: str, y: str, kind: str, arg: str | None = None) -> PathQuery:
        q = self.var(x, y)
        return replace(q, edges=q.edges + (Edge(x, y, kind, arg).simplified(),))

    def child(self, x: str, y: str) -> PathQuery:
        return self.edge(x, y, "child")

    def feature(self, x: str, y: str, feature: str) -> PathQuery:
        return self.edge(x, y, "feature", feature)

    def descendant(self, x: str, y: str) -> PathQuery:
        return self.edge(x, y, "descendant")

    def path(self, x: str, y: str, expression: str) -> PathQuery:
        compile_path(expression)
        return self.edge(x, y, "path", expression)

    def value(self, x: str, op: str, y: str, attr: str) -> PathQuery:
        if op not in ("=", "!=", "<", "<="):
            raise ValueError(f"unknown comparison {op}")
        if x == y:
            raise ValueError("a comparison ties two variables")
        q = self.var(x, y)
        return replace(q, values=q.values + ((x, op, y, attr),))

    def order(self, left: str, right: str) -> PathQuery:
        """Siblings: the match of `left` ends before that of `right` begins."""
        return replace(self, orders=self.orders + ((left, right),))

    def exists(self, *names: str) -> PathQuery:
        return replace(self, hidden=self.hidden | set(names))

    def without(self, *, values: bool = False, orders: bool = False, hidden: bool = False) -> PathQuery:
        return replace(self, values=() if values else self.values, orders=() if orders else self.orders, hidden=frozenset() if hidden else self.hidden)

    def with_value_edges(self) -> PathQuery:
        """Comparisons as edges: they join candidates like any other constraint."""
        return replace(self, edges=self.edges + tuple(Edge(x, y, "value", f"{op} {attr}") for x, op, y, attr in self.values), values=())

    def part(self, names: frozenset[str]) -> PathQuery:
        """The query on a component alone."""
        return PathQuery(
            tuple(v for v in self.vars if v in names), tuple(a for a in self.labels if a[0] in names), tuple(a for a in self.texts if a[0] in names),
            tuple(e for e in self.edges if e.x in names), tuple(a for a in self.values if a[0] in names), tuple(a for a in self.orders if a[0] in names),
            self.hidden & names,
        )

    def and_(self, other: PathQuery) -> PathQuery:
        """Both queries' constraints on the variables of both."""
        joined = {f: tuple(dict.fromkeys(getattr(self, f) + getattr(other, f))) for f in ("vars", "labels", "texts", "edges", "values", "orders")}
        return PathQuery(**joined, hidden=self.hidden | other.hidden)

    def labels_of(self, var: str) -> list[str]:
        return sorted({label for v, label in self.labels if v == var})

    def weight(self) -> int:
        """Size: a variable weighs 1 and its labels; an edge 1."""
        return len(self.vars) + len(set(self.labels)) + len(self.edges)


ATOM = re.compile(
    r"\s*(?:(?P<label>[\w:=.#-]+)\((?P<of>\w+)\)|(?P<x>\w+)\s*(?:=(?P<plus>\+)>|-(?:\[(?P<path>[^\]]*)\]-)?>)\s*(?P<y>\w+)"
    r"|(?P<a>\w+)\.(?P<attr>\w+)\s*(?P<op>!=|<=|=|<)\s*(?P<b>\w+)\.(?P=attr)|(?P<l>\w+)\s*<<\s*(?P<r>\w+)|exists\s+(?P<ex>\w+))\s*(?:,|$)"
)


def parse_query(text: str) -> PathQuery:
    """`type:part(y), x -> y, x -[supplies]-> y, x -[(a.b)*]-> y, x =+> t, y.v = z.v, y << z, exists t`.

    `->` is a child, `-[f]->` a feature or regular path, `=+>` a descendant, `<<` sibling order; `label(x)` labels.
    """
    q, at = PathQuery(), 0
    while at < len(text.rstrip()):
        m = ATOM.match(text, at)
        if not m:
            raise ValueError(f"cannot read the query at {text[at:at + 40]!r}")
        at = m.end()
        if m["label"]:
            q = q.var(m["of"]) if m["label"] == "any" else q.label(m["of"], m["label"])
        elif m["x"]:
            q = q.descendant(m["x"], m["y"]) if m["plus"] else q.path(m["x"], m["y"], m["path"]) if m["path"] is not None else q.child(m["x"], m["y"])
        elif m["a"]:
            q = q.value(m["a"], m["op"], m["b"], m["attr"])
        elif m["l"]:
            q = q.order(m["l"], m["r"])
        else:
            q = q.exists(m["ex"])
    return q
