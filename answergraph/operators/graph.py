"""Answer graphs: a candidate set for each variable and a link set for each query edge, and what is read off them."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..model import LOCAL, GraphDB
from ..plans.query import PathQuery
from ..storage import Tables


class Lazy(dict):
    """A mapping whose values may be functions: each is called when it is first asked for, so links that nobody reads
    are never planned."""

    def __getitem__(self, key):
        value = super().__getitem__(key)
        if callable(value) and not isinstance(value, DataFrame):
            value = value()
            self[key] = value
        return value

    def items(self):
        return [(k, self[k]) for k in self]

    def values(self):
        return [self[k] for k in self]

    def __or__(self, other):
        out = Lazy(dict.items(self))
        out.update(dict.items(other))
        return out

    def __ror__(self, other):
        return Lazy(dict.items(other)) | self

    def copy(self):
        return Lazy(dict.items(self))


@dataclass
class AnswerGraph:
    """`slots[var]` has node_id; `links[x, y]` has src, dst.  `status` is tight (all is used by an answer) or loose."""

    spark: SparkSession
    query: PathQuery
    slots: dict[str, DataFrame]
    links: dict[tuple[str, str], DataFrame]
    status: str = "tight"
    db: GraphDB | None = None
    metrics: dict = field(default_factory=dict)

    def candidates(self, local: bool = False) -> DataFrame:
        node = F.col("node_id").bitwiseAND(F.lit(LOCAL)) if local else F.col("node_id")
        frames = [df.select(F.lit(v).alias("var"), node.alias("node_id")) for v, df in self.slots.items()]
        return reduce(DataFrame.unionByName, frames)

    def link_rows(self, local: bool = False) -> DataFrame:
        own = (lambda c: F.col(c).bitwiseAND(F.lit(LOCAL)).alias(c)) if local else F.col
        frames = [df.select(F.lit(x).alias("src_var"), F.lit(y).alias("dst_var"), own("src"), own("dst")) for (x, y), df in self.links.items()]
        return reduce(DataFrame.unionByName, frames) if frames else self.spark.createDataFrame([], "src_var string, dst_var string, src long, dst long")

    def materialise(self) -> AnswerGraph:
        """The same graph with its slots and links written."""
        saved = Tables(self.spark, "graph").save_all({f"slot-{v}": df for v, df in self.slots.items()} | {f"link-{x}-{y}": df for (x, y), df in self.links.items()})
        return replace(self, slots={v: saved[f"slot-{v}"] for v in self.slots}, links={(x, y): saved[f"link-{x}-{y}"] for x, y in self.links})

    def order(self) -> list[tuple[str, str]]:
        """Links so that each touches a variable seen before, where the query is connected."""
        left, seen, out = list(self.links), set(), []
        while left:
            nxt = next((p for p in left if seen & set(p)), left[0])
            left.remove(nxt)
            seen |= set(nxt)
            out.append(nxt)
        return out

    def answers(self, limit: int | None = None, vars: list[str] | None = None) -> DataFrame:
        """Instantiations, a column a variable, by joins along the links; on a tight tree graph none ends in a dead end."""
        out, bound = None, set()
        for x, y in self.order():
            link = self.links[x, y].select(F.col("src").alias(x), F.col("dst").alias(y)) if x != y else self.links[x, y].where("src = dst").select(F.col("src").alias(x))
            if out is None:
                out = link
            elif bound & {x, y}:
                out = out.join(link, sorted(bound & {x, y}))
            else:
                out = _product(out, link)
            bound |= {x, y}
        for v, df in self.slots.items():
            if v not in bound:
                own = df.select(F.col("node_id").alias(v))
                out = own if out is None else _product(out, own)
                bound.add(v)
        out = self._checked(out)
        out = out.select(*vars).distinct() if vars else out.select(*self.slots)
        return out.limit(limit) if limit is not None else out

    def _checked(self, rows: DataFrame) -> DataFrame:
        """Order and value atoms are not in the links alone: those whose variables are all there are looked at again."""
        q = self.query
        if q.orders and self.db is not None:
            for a, b in [o for o in q.orders if set(o) <= set(self.slots)]:
                ends = self.db.intervals.select(F.col("node_id").alias(a), F.col("last_pre").alias("_end"))
                begins = self.db.intervals.select(F.col("node_id").alias(b), F.col("pre").alias("_begin"))
                rows = rows.join(ends, a).join(begins, b).where("_end < _begin").drop("_end", "_begin")
        if self.db is not None and (x := [v for v in q.values if {v[0], v[2]} <= set(self.slots)]):
            for a, op, b, attr in x:
                left = self.db.nodes.select(F.col("node_id").alias(a), F.col(attr).alias("_a"))
                right = self.db.nodes.select(F.col("node_id").alias(b), F.col(attr).alias("_b"))
                rows = rows.join(left, a).join(right, b).where(f"_a {op} _b").drop("_a", "_b")
        return rows

    def is_instantiation(self, rows: DataFrame) -> DataFrame:
        """The given mappings that hold: a semi-join for each link set."""
        for v, df in self.slots.items():
            rows = rows.join(df.select(F.col("node_id").alias(v)), v, "left_semi")
        for (x, y), df in self.links.items():
            rows = rows.join(df.select(F.col("src").alias(x), F.col("dst").alias(y)), [x, y], "left_semi")
        return rows

    def _tree(self, first: str | None = None) -> list[tuple[str, str]]:
        """(parent, child) outwards from a variable: the given one, else one without links from above."""
        if len(self.links) >= len(self.slots):
            raise ValueError("the query is no tree: count through answers()")
        out, seen, below = [], set(), {y for _, y in self.links}
        for root in [*([first] if first else []), *[v for v in self.slots if v not in below], *self.slots]:
            if root in seen:
                continue
            seen.add(root)
            todo = [root]
            while todo:
                v = todo.pop(0)
                for x, y in self.links:
                    if v in (x, y) and (w := y if v == x else x) not in seen:
                        seen.add(w)
                        out.append((v, w))
                        todo.append(w)
        return out

    def _summed(self, source: str, target: str, weights: DataFrame) -> DataFrame:
        """For each candidate of `target` with a link: node_id and m, the weights (node_id, n) of its candidates of `source`.

        Descendant links on sequences need no pairs: the sum before (or behind) a position is a running one.
        """
        forwards = (source, target) in self.links
        x, y = (source, target) if forwards else (target, source)
        edges = [e for e in self.query.edges if (e.x, e.y) == (x, y)]
        total = F.sum("n").cast("decimal(38,0)")
        if self.status == "tight" and not self.query.orders and len(edges) == 1 and edges[0].kind == "descendant" and self.db is not None and self.db.kind == "S" and self.db.positions is not None:
            none = F.lit(None).cast("decimal(38,0)")
            gives = weights.join(self.db.positions, "node_id").select("node_id", "seq_id", "pos", "n", F.lit(0).alias("asks"))
            asks = self.slots[target].select("node_id").join(self.db.positions, "node_id").select("node_id", "seq_id", "pos", none.alias("n"), F.lit(1).alias("asks"))
            line = W.partitionBy("seq_id").orderBy(F.col("pos") if forwards else F.desc("pos"), F.desc("asks")).rowsBetween(W.unboundedPreceding, 0)
            summed = gives.unionByName(asks).withColumn("m", F.sum("n").over(line).cast("decimal(38,0)"))
            return summed.where("asks = 1 AND m IS NOT NULL").select("node_id", "m")
        near, far = ("src", "dst") if forwards else ("dst", "src")
        link = self.links[x, y].select(F.col(near).alias("node_id"), F.col(far).alias("to"))
        return link.join(weights, "node_id").groupBy(F.col("to").alias("node_id")).agg(total.alias("m"))

    def _ordered(self, parent: str, group: list[str], below: dict[str, DataFrame]) -> DataFrame:
        """node_id of the parent and m: how many ways its children of a group of variables stand in their order.

        The order atoms of the group must form a tree; a running sum over a parent's children replaces their pairs.
        """
        atoms = [o for o in self.query.orders if set(o) <= set(group)]
        if len(atoms) != len(group) - 1:
            raise ValueError("order constraints with a cycle among the children of a variable: count through answers()")
        spans = self.db.intervals.select(F.col("node_id").alias("dst"), "pre", "last_pre")

        def rows(v: str, above: str | None) -> DataFrame:
            out = self.links[parent, v].join(below[v].withColumnRenamed("node_id", "dst"), "dst").join(spans, "dst").select("src", "dst", "pre", "last_pre", "n")
            for a, b in atoms:
                if v in (a, b) and (w := b if v == a else a) != above:
                    other, earlier = rows(w, v), w == a  # w ends before v begins, or v ends before w begins
                    gives = other.select("src", F.col("last_pre" if earlier else "pre").alias("at"), F.col("n").alias("w"), F.lit(None).cast("long").alias("dst"), F.lit(0).alias("asks"))
                    asks = out.select("src", F.col("pre" if earlier else "last_pre").alias("at"), F.lit(None).cast("decimal(38,0)").alias("w"), "dst", F.lit(1).alias("asks"))
                    line = W.partitionBy("src").orderBy(F.col("at") if earlier else F.desc("at"), F.desc("asks")).rowsBetween(W.unboundedPreceding, 0)
                    got = gives.unionByName(asks).withColumn("m", F.sum("w").over(line)).where("asks = 1 AND m IS NOT NULL").select("src", "dst", "m")
                    out = out.join(got, ["src", "dst"]).withColumn("n", (F.col("n") * F.col("m")).cast("decimal(38,0)")).drop("m")
            return out

        return rows(group[0], None).groupBy(F.col("src").alias("node_id")).agg(F.sum("n").cast("decimal(38,0)").alias("m"))

    def counts(self, first: str | None = None) -> dict[str, DataFrame]:
        """For each variable, node_id and the number of answers below it (seen from `first`, or from where the query begins),
        without listing any (sums over products)."""
        exact = F.lit(1).cast("decimal(38,0)")
        below = {v: df.select("node_id", exact.alias("n")) for v, df in self.slots.items()}
        tree = self._tree(first)
        above = {c: p for p, c in tree}
        if any(above.get(a) is None or above.get(a) != above.get(b) for a, b in self.query.orders if {a, b} <= set(self.slots)):
            raise ValueError("order constraints between other variables than children of one: count through answers()")
        for parent in reversed(list(dict.fromkeys(p for p, _ in tree))):
            left = [c for p, c in tree if p == parent]
            while left:
                group, todo = [], [left[0]]
                while todo:
                    v = todo.pop()
                    if v not in group:
                        group.append(v)
                        todo += [w for o in self.query.orders if v in o for w in o if w in left]
                left = [c for c in left if c not in group]
                summed = self._summed(group[0], parent, below[group[0]]) if len(group) == 1 else self._ordered(parent, group, below)
                below[parent] = below[parent].join(summed, "node_id").select("node_id", (F.col("n") * F.col("m")).cast("decimal(38,0)").alias("n"))
        return below

    def count_answers(self) -> DataFrame:
        """One row: how many answers the graph stands for."""
        below, tree = self.counts(), self._tree()
        roots = [v for v in self.slots if v not in {c for _, c in tree}]
        totals = [below[r].agg(F.coalesce(F.sum("n"), F.lit(0)).alias(f"n{i}")) for i, r in enumerate(roots)]
        out = totals[0]
        for t in totals[1:]:
            out = out.crossJoin(t)  # a row each
        return out.select(reduce(lambda a, b: a * b, [F.col(f"n{i}") for i in range(len(roots))]).cast("decimal(38,0)").alias("n_answers"))

    def marginals(self) -> DataFrame:
        """var, node_id and the number of answers through each candidate (connected tree queries without order atoms)."""
        if self.query.orders:
            raise ValueError("order constraints tie siblings: count through answers()")
        below, tree = self.counts(), self._tree()
        if len(tree) != len(self.slots) - 1:
            raise ValueError("the query has parts: take the marginals of each")
        root = tree[0][0] if tree else next(iter(self.slots))
        through = {root: below[root].select("node_id", F.col("n").alias("t"))}
        for parent, child in tree:
            # the parent's answers, shared among its links in proportion to what lies below each child
            total = self._summed(child, parent, below[child])
            share = through[parent].join(total, "node_id").select("node_id", F.round(F.col("t") / F.col("m")).cast("decimal(38,0)").alias("n"))
            got = self._summed(parent, child, share)
            through[child] = below[child].join(got, "node_id").select("node_id", (F.col("n") * F.col("m")).cast("decimal(38,0)").alias("t"))
        return reduce(DataFrame.unionByName, [df.select(F.lit(v).alias("var"), "node_id", F.col("t").alias("n_answers")) for v, df in through.items()])

    def link_counts(self, x: str, y: str) -> DataFrame:
        """src, dst and the number of answers through each link of (x, y) (as marginals)."""
        rows = self.marginals()
        t = rows.where(F.col("var") == x).select(F.col("node_id").alias("src"), F.col("n_answers").alias("t"))
        below = self.counts(x)[y]  # seen from x, y is below
        total = self._summed(y, x, below).withColumnRenamed("node_id", "src")
        link = self.links[x, y].join(t, "src").join(total, "src").join(below.withColumnRenamed("node_id", "dst"), "dst")
        return link.select("src", "dst", (F.round(F.col("t") / F.col("m")) * F.col("n")).cast("decimal(38,0)").alias("n_answers"))

    def bottlenecks(self, min_share: float = 0.5) -> DataFrame:
        """Candidates that carry at least this share of all answers, where a slot offers a choice."""
        rows, total = self.marginals(), self.count_answers()
        several = rows.groupBy("var").agg(F.count("*").alias("slot")).where("slot > 1")
        shared = rows.join(several, "var").drop("slot").crossJoin(F.broadcast(total.withColumnRenamed("n_answers", "total")))  # one row
        return shared.withColumn("share", F.expr("cast(n_answers as double) / cast(total as double)")).where(F.col("share") >= min_share).drop("total")

    def to_dot(self, max_nodes: int = 200) -> str:
        """A drawing: a box for each slot, a line for each link, of at most so many candidates a slot."""
        out, shown = ["digraph answers {", "  rankdir=TB;"], {}
        for v, df in self.slots.items():
            shown[v] = {r.node_id for r in df.orderBy("node_id").limit(max_nodes).collect()}
            names = " ".join(f'"{v}:{n}";' for n in sorted(shown[v]))
            out.append(f'  subgraph "cluster_{v}" {{ label="{v}"; {names} }}')
        for (x, y), df in self.links.items():
            for r in df.orderBy("src", "dst").limit(max_nodes * 4).collect():
                if r.src in shown[x] and r.dst in shown[y]:
                    out.append(f'  "{x}:{r.src}" -> "{y}:{r.dst}";')
        return "\n".join([*out, "}"])


#: Parts that the rows of a product are dealt to.
SHARES = 64


def _product(a: DataFrame, b: DataFrame) -> DataFrame:
    """All combinations of parts that no constraint ties: what the answers of a disconnected query are.  One side is dealt
    to shares, the other copied to each, so no task gets a whole side's product."""
    left = a.withColumn("_share", F.pmod(F.xxhash64(*a.columns), F.lit(SHARES)))
    return left.join(b.withColumn("_share", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(SHARES - 1).cast("long")))), "_share").drop("_share")


def empty_graph(spark: SparkSession, q: PathQuery, db: GraphDB | None = None, slots=None, links=None) -> AnswerGraph:
    """No candidates and no links: made without a scan."""
    slots = [v for v in q.vars if v not in q.hidden] if slots is None else slots
    links = [(e.x, e.y) for e in q.edges if not {e.x, e.y} & q.hidden] if links is None else links
    nodes, pairs = spark.createDataFrame([], "node_id long"), spark.createDataFrame([], "src long, dst long")
    return AnswerGraph(spark, q, {v: nodes for v in slots}, {p: pairs for p in links}, "tight", db)
