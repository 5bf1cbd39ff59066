"""Queries with undirected cycles, and value comparisons: loose graphs, and exact ones (within a budget, if a caller names one)."""

from __future__ import annotations

from dataclasses import dataclass, replace
from functools import partial, reduce

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..model import GraphDB
from ..plans.classify import Estimate, choose_spanning, classify_query, elimination, merge_parallel
from ..plans.query import PathQuery
from ..storage import Tables, sorting
from .graph import AnswerGraph, Lazy, empty_graph
from .reduce import build_tree, pairs_all, seed_slot, semi_all, tree_walk
from .support import prune_supports


#: Pairs of a hub's links that one share of a join makes, about: larger hubs are dealt to more shares.
HUB_PAIRS = 1 << 24


class BudgetExceeded(RuntimeError):
    """The exact graph would take more intermediate rows than allowed."""


def pair_sizes(db: GraphDB, q: PathQuery) -> dict[tuple[str, str], float]:
    """Rough numbers of pairs for each ordered pair of variables: edges of the feature, and more for longer paths.

    One pass over the features of the edges; candidates by label are counted in one pass over the labels.
    """
    by_feature = {r.feature: r.n for r in db.edges.groupBy("feature").agg(F.count("*").alias("n")).collect()}  # a row a feature
    wanted = sorted({label for _, label in q.labels})
    by_label = {r.label: r.n for r in db.labels.where(F.col("label").isin(wanted)).groupBy("label").agg(F.count("*").alias("n")).collect()} if wanted else {}
    every = sum(by_feature.values()) or 1
    nodes = max(every, 1)
    share = {v: min([by_label.get(label, 0) / nodes for label in q.labels_of(v)] or [1.0]) for v in q.vars}
    out = {}
    for pair, edges in merge_parallel(q).items():
        rows = min(
            {"feature": by_feature.get(e.arg, 0), "child": every, "descendant": every * (db.depth or 8), "path": every * (db.depth or 8), "value": nodes * nodes}[e.kind] for e in edges
        )
        out[pair] = rows * min(share[pair[0]], share[pair[1]], 1.0)
    return out


def build_loose(db: GraphDB, q: PathQuery, spanning: list[tuple[str, str]] | None = None, prune: str = "ac", method: str = "tree") -> AnswerGraph:
    """An upper approximation: every answer is in it, perhaps more.

    `tree`: the tight graph of a spanning forest (by default the one with the fewest pairs, from counts of features and
    labels), the links of the omitted edges between its candidates, then (unless prune is 'none') pruning by supports.
    `ac`: all links between label-fitting nodes, pruned, without a forest.
    """
    q = q.with_value_edges()
    merged = merge_parallel(q)
    if method == "ac":
        slots = {v: seed_slot(db, q, v) for v in q.vars}
        links = {p: pairs_all(db, edges, slots[p[0]], slots[p[1]]) for p, edges in merged.items()}
        return prune_supports(AnswerGraph(db.spark, q, {v: df.select("node_id") for v, df in slots.items()}, links, "loose", db))
    base = build_tree(db, q.without(orders=True), spanning or choose_spanning(q, pair_sizes(db, q)), tables=Tables(db.spark, "loose"))
    links = Lazy({p: partial(pairs_all, db, edges, base.slots[p[0]], base.slots[p[1]]) if p not in base.links else dict.__getitem__(base.links, p) for p, edges in merged.items()})
    graph = AnswerGraph(db.spark, q, base.slots, links, "loose", db)
    return prune_supports(graph) if prune == "ac" else graph


def build_values(db: GraphDB, q: PathQuery, values: str = "exact", budget_rows: int | None = None) -> AnswerGraph:
    """Value comparisons: `coarsen` leaves them out (loose), `prune` takes them as links and prunes (tight only if the
    query has no undirected cycle with them), `exact` joins."""
    from .planner import build

    if values == "coarsen":
        return replace(build(db, q.without(values=True)), query=q, status="loose")
    if values == "prune":
        return replace(build_loose(db, q), status="tight" if classify_query(q.with_value_edges()).forest else "loose")
    return build(db, q, "auto" if budget_rows else "tight", budget_rows)


def estimates(frames: list[DataFrame]) -> list[Estimate]:
    """Rows and different values of written relations, from one pass over each in one job."""
    rows = [
        df.agg(F.count("*").alias("n"), F.map_from_arrays(F.array(*[F.lit(c) for c in df.columns]), F.array(*[F.approx_count_distinct(c, 0.02) for c in df.columns])).alias("values"))
        .select(F.lit(k).alias("k"), "n", "values") for k, df in enumerate(frames)
    ]
    found = {r.k: Estimate(float(r.n), {v: float(n) for v, n in r["values"].items()}) for r in reduce(DataFrame.unionByName, rows).collect()}  # a row a relation
    return [found[k] for k in range(len(frames))]


def joined_size(a: DataFrame, b: DataFrame, on: list[str]) -> int:
    """How many rows the join would have, from counts of its keys alone."""
    counts = a.groupBy(*on).agg(F.count("*").alias("_a")).join(b.groupBy(*on).agg(F.count("*").alias("_b")), on)
    return counts.agg(F.coalesce(F.sum(F.col("_a").cast("decimal(38,0)") * F.col("_b")), F.lit(0))).first()[0]


def joined(a: DataFrame, b: DataFrame, budget_rows: int | None, what: str, known: tuple[Estimate, Estimate] | None = None) -> DataFrame:
    """The join on all common columns.  With a budget its size is counted, from the keys alone, before it is made, unless it
    is `known` that it cannot pass: a side with unique keys, or sides whose product is within the budget."""
    on = [c for c in a.columns if c in b.columns]
    if set(b.columns) <= set(a.columns):
        return a.join(b, on, "left_semi")
    if not on:
        from .graph import _product

        if budget_rows is not None and a.count() * b.count() > budget_rows:
            raise BudgetExceeded(f"{what}: the product is larger than the budget of {budget_rows} rows")
        return _product(a, b)
    safe = known is not None and (known[0].rows * known[1].rows <= budget_rows if budget_rows is not None else True)
    safe = safe or known is not None and any(k.unique(set(on)) for k in known) and max(k.rows for k in known) * 2 <= (budget_rows or 0)
    if budget_rows is not None and not safe and (size := joined_size(a, b, on)) > budget_rows:
        raise BudgetExceeded(f"{what}: {size} rows, the budget is {budget_rows}")
    return a.join(b, on)


def link_columns(links, x: str, y: str) -> DataFrame:
    df = links[x, y]
    if x == y:
        return df.where("src = dst").select(F.col("src").alias(x)).distinct()
    return df.select(F.col("src").alias(x), F.col("dst").alias(y))


def exact_by_join(loose: AnswerGraph, budget_rows: int | None = None) -> AnswerGraph:
    """Joins the links to the answers once (written) and projects them to slots and links."""
    if not loose.links:
        return replace(loose, status="tight")
    tables, rows = Tables(loose.spark, "exact"), None
    for x, y in loose.order():
        link = link_columns(loose.links, x, y)
        rows = link if rows is None else joined(rows, link, budget_rows, "answers")
    for v, df in loose.slots.items():
        rows = joined(rows, df.select(F.col("node_id").alias(v)), budget_rows, "answers")
    rows = tables.save(loose._checked(rows).select(*loose.slots), "answers")
    slots = {v: rows.select(F.col(v).alias("node_id")).distinct() for v in loose.slots}
    links = {(x, y): rows.select(F.col(x).alias("src"), F.col(y).alias("dst")).distinct() for x, y in loose.links}
    return replace(loose, slots=slots, links=links, status="tight")


@dataclass
class Relation:
    """Rows over some variables, the links whose pairs they hold, and what is known of their number."""

    rows: DataFrame
    links: list
    size: Estimate


@dataclass(frozen=True)
class Test:
    """A comparison of two variables that needs no pairs of its own: a bag that holds both is filtered by it."""

    x: str
    y: str
    op: str
    attr: str  # of the nodes; None for an order: the first ends before the second begins

    def sides(self, db: GraphDB, slots: dict[str, DataFrame]) -> tuple[DataFrame, DataFrame]:
        """The values of each variable's candidates: (x, left) and (y, right)."""
        if self.attr is None:
            ends = lambda v, c, name: db.intervals.join(slots[v].select("node_id"), "node_id", "left_semi").select(F.col("node_id").alias(v), F.col(c).alias(name))
            return ends(self.x, "last_pre", "left"), ends(self.y, "pre", "right")
        rows = db.nodes.join(slots[self.x].select("node_id").unionByName(slots[self.y].select("node_id")).distinct(), "node_id", "left_semi")
        rows = rows.where(F.col(self.attr).isNotNull()).select("node_id", F.col(self.attr).alias("value"))
        if self.op == "!=" and self.attr == "text":  # equal texts get one number, so bags need not hold texts
            rows = rows.join(rows.groupBy("value").agg(F.min("node_id").alias("number")), "value").select("node_id", F.col("number").alias("value"))
        return rows.select(F.col("node_id").alias(self.x), F.col("value").alias("left")), rows.select(F.col("node_id").alias(self.y), F.col("value").alias("right"))


def tests_of(q: PathQuery) -> tuple[dict[tuple[str, str], list[Test]], list[Test]]:
    """Comparisons other than equality by pair of variables, and orders: their pairs are a share of all pairs."""
    merged = {p: [Test(*p, *e.arg.split(" ")) for e in edges if e.kind == "value" and not e.arg.startswith("= ")] for p, edges in merge_parallel(q).items() if p[0] != p[1]}
    return {p: found for p, found in merged.items() if found}, [Test(a, b, "<", None) for a, b in q.orders]


def met(bag: list[DataFrame], tests: list[Test], db: GraphDB, slots: dict[str, DataFrame]) -> tuple[list[DataFrame], list]:
    """The relations of a bag with the values that its tests compare, and the conditions on their join."""
    conditions = []
    for k, t in enumerate(tests):
        for (v, name), side in zip(((t.x, "left"), (t.y, "right")), t.sides(db, slots)):
            at = next(i for i, df in enumerate(bag) if v in df.columns)
            bag[at] = bag[at].join(side.withColumnRenamed(name, f"_{name}{k}"), v)
        conditions.append(f"_left{k} {t.op} _right{k}")
    return bag, conditions


def bags_of(graph: AnswerGraph, tables: Tables, budget_rows: int | None, stop_if_empty: bool = False, raw: bool = False) -> list[tuple[str, list, DataFrame, list]] | None:
    """Variables leave one by one: all relations that hold a variable are joined to its bag, and what the bag says of the
    others goes on as a relation among them.  The links are written first, and their sizes choose the order.  In a `raw` graph
    (with all links that its candidates have) comparisons and orders are tests of the first bag that holds both variables;
    only where none does, their own pairs are made.

    A row for each variable: it, the links in the bag, the bag, its message's variables.  None as soon as a relation is found
    empty, if asked."""
    compared, orders = tests_of(graph.query) if raw else ({}, [])
    merged = merge_parallel(graph.query)
    frames = {}
    for p in graph.links:
        if p not in compared:
            frames["-".join(p)] = link_columns(graph.links, *p)
        elif rest := [e for e in merged[p] if e.kind != "value" or e.arg.startswith("= ")]:
            frames["-".join(p)] = link_columns({p: pairs_all(graph.db, rest, graph.slots[p[0]], graph.slots[p[1]])}, *p)
    bound = {v for name in frames for v in name.split("-")}
    frames |= {v: df.select(F.col("node_id").alias(v)) for v, df in graph.slots.items() if v not in bound}
    saved = tables.save_all(frames)
    sizes = estimates(list(saved.values()))
    if stop_if_empty and not all(size.rows for size in sizes):
        return None
    pool = [Relation(sorting(df), [p] if len(p := tuple(name.split("-"))) == 2 else [], size) for (name, df), size in zip(saved.items(), sizes)]
    waiting = [*compared.items(), *(((t.x, t.y), [t]) for t in orders)]
    most = {v: min(size.values[v] for size in sizes if v in size.values) for v in graph.slots}
    out = []
    for v in elimination(sizes + [Estimate(most[x] * most[y], {x: most[x], y: most[y]}) for (x, y), _ in waiting]):
        mine = sorted((r for r in pool if v in r.rows.columns), key=lambda r: (-len(r.rows.columns), r.size.rows))
        pool = [r for r in pool if v not in r.rows.columns]
        together = {c for r in mine for c in r.rows.columns}
        for p, tests in waiting:
            if v in p and not set(p) <= together:  # no other constraint brings them together
                if tests[0].attr is None:
                    other = p[0] if v == p[1] else p[1]
                    found = graph.slots[other].select(F.col("node_id").alias(other))
                    mine.append(Relation(found, [], Estimate(most[other], {other: most[other]})))
                else:
                    found = link_columns({p: pairs_all(graph.db, [e for e in merged[p] if e.kind == "value"], graph.slots[p[0]], graph.slots[p[1]])}, *p)
                    mine.append(Relation(found, [], Estimate(most[p[0]] * most[p[1]], {c: most[c] for c in p})))
                together |= set(p)
        now = [(p, tests) for p, tests in waiting if set(p) <= together]
        waiting = [w for w in waiting if w not in now]
        rows, conditions = met([r.rows for r in mine], [t for _, tests in now for t in tests], graph.db, graph.slots)
        bag, held, size = rows[0], list(mine[0].links), mine[0].size
        for r, df in zip(mine[1:], rows[1:]):
            bag = joined(bag, df, budget_rows, f"the bag of {v}", (size, r.size))
            held, size = held + r.links, size.joined(r.size)
        for condition in conditions:
            bag = bag.where(condition)
        bag = bag.drop(*[c for c in bag.columns if c.startswith(("_left", "_right"))])
        held += [p for p, tests in now if tests[0].attr is not None and p not in held]
        rest = [c for c in bag.columns if c != v]
        if len(mine) > 1 or conditions:
            bag = tables.save(bag, f"bag-{v}")
        if stop_if_empty and bag.isEmpty():
            return None
        if rest:
            pool.append(Relation(sorting(bag).select(*rest).distinct(), [], size.without(v)))
        out.append((v, held, bag, rest))
    return out


def exact_by_bags(graph: AnswerGraph, budget_rows: int | None = None, raw: bool = False) -> AnswerGraph:
    """The tight graph of any query from its links: bags are joined forwards and reduced backwards by semi-joins, so each
    row left in a bag is in an answer.  Bags hold as many variables as the query's width asks for, never whole answers.
    Order constraints are not in the links of a graph that is not `raw`: with them, its answers are joined in full."""
    if graph.query.orders and not raw:
        return exact_by_join(graph, budget_rows)
    if not graph.links:
        return replace(graph, status="tight")
    tables = Tables(graph.spark, "bags")
    bags = bags_of(graph, tables, budget_rows, raw=raw)
    final: dict[str, DataFrame] = {}
    order = [v for v, *_ in bags]
    slots, links = {}, {}
    for v, held, bag, rest in reversed(bags):
        if rest:  # the bag that took this one's message: the next one to go among its variables
            above = min(rest, key=order.index)
            own = [c for c in rest if c in final[above].columns]
            bag = bag.join(final[above].select(*own).distinct(), own, "left_semi")
        takes = any(r and min(r, key=order.index) == v for _, _, _, r in bags)
        final[v] = tables.save(bag, f"final-{v}") if takes and rest else bag
        slots[v] = final[v].select(F.col(v).alias("node_id")).distinct()
        for x, y in held:
            links[x, y] = final[v].select(F.col(x).alias("src"), F.col(y).alias("dst")).distinct()
    if any(slots[v].isEmpty() for v, _, _, rest in bags if not rest):
        return replace(empty_graph(graph.spark, graph.query, graph.db, list(graph.slots), list(graph.links)), metrics=graph.metrics)
    metrics = graph.metrics | {"width": max(len(bag.columns) for _, _, bag, _ in bags) - 1}
    return replace(graph, slots={v: slots[v] for v in graph.slots}, links={p: links[p] for p in graph.links}, status="tight", metrics=metrics)


def cut_variables(q: PathQuery) -> list[str]:
    """Variables whose removal leaves a forest: greedily, the one on most remaining edges of a cycle."""
    pinned: list[str] = []
    while True:
        rest = PathQuery(tuple(v for v in q.vars if v not in pinned), edges=tuple(e for e in q.edges if not {e.x, e.y} & set(pinned)))
        if classify_query(rest).forest:
            return pinned
        degree = {v: sum(v in (e.x, e.y) for e in rest.edges) for v in rest.vars}
        pinned.append(max(sorted(degree), key=degree.get))


def pinned_reduction(loose: AnswerGraph, pins: list[str], budget_rows: int | None = None) -> AnswerGraph:
    """Exact by conditioning: assignments of the pinned variables are key columns of the links, and the forest that is
    left is reduced for all assignments at once.

    The assignments are taken into each link that touches a pinned variable, which leaves relations over the key and one
    or two variables more; these are met like the bags of a forest.
    """
    pins = [v for v in loose.slots if v in pins]
    rows = None
    for v in pins:
        own = loose.slots[v].select(F.col("node_id").alias(v))
        rows = own if rows is None else joined(rows, own, None, "pins") if not any({v, w} <= set(p) for w in rows.columns for p in loose.links) else rows
        for p in loose.links:
            if v in p and set(p) <= set(rows.columns) | {v} and set(p) <= set(pins):
                rows = joined(rows, link_columns(loose.links, *p), budget_rows, "pinned assignments")
    tables = Tables(loose.spark, "pins")
    assigned = tables.save(rows.distinct(), "assigned")
    keyed = {}
    for v in loose.slots:
        if v in pins:
            continue
        own = None
        for p in loose.links:
            if v in p and (set(p) - {v}) & set(pins):
                link = link_columns(loose.links, *p)
                own = joined(assigned, link, budget_rows, f"{v} by assignment") if own is None else own.join(link, [c for c in link.columns], "left_semi")
        if own is not None:
            keyed[v] = own
    # the forest that is left, every relation with the whole key: pins as one more shared set of columns
    forest = [(p, link_columns(loose.links, *p)) for p in loose.links if not set(p) & set(pins)]
    order = [v for v in elimination([Estimate(1e6, {x: 1e6, y: 1e6}) for (x, y), _ in forest]) if v not in pins]
    order += [v for v in loose.slots if v not in pins and v not in order]
    bags, pool = [], [([], df) for df in keyed.values()] + [([p], df) for p, df in forest]
    for v in order:
        mine = sorted([r for r in pool if v in r[1].columns], key=lambda r: -len(r[1].columns))
        pool = [r for r in pool if v not in r[1].columns]
        if not mine:
            mine = [([], loose.slots[v].select(F.col("node_id").alias(v)))]
        bag, held = mine[0][1], list(mine[0][0])
        for links, df in mine[1:]:
            bag, held = joined(bag, df, budget_rows, f"the bag of {v}"), held + links
        bag = tables.save(bag, f"bag-{v}")
        rest = [c for c in bag.columns if c != v]
        if rest:
            pool.append(([], bag.select(*rest).distinct()))
        bags.append((v, held, bag))
    for _, df in pool:
        assigned = joined(assigned, df, budget_rows, "assignments")
    final = tables.save(assigned, "alive")
    out, links = {v: final.select(F.col(v).alias("node_id")).distinct() for v in pins}, {}
    done = [final]
    for v, held, bag in reversed(bags):
        for df in done:
            if own := [c for c in bag.columns if c in df.columns]:
                bag = bag.join(df.select(*own).distinct(), own, "left_semi")
        bag = tables.save(bag, f"final-{v}")
        done.append(bag)
        out[v] = bag.select(F.col(v).alias("node_id")).distinct()
        for x, y in held:
            links[x, y] = bag.select(F.col(x).alias("src"), F.col(y).alias("dst")).distinct()
        for x, y in loose.links:
            if (x, y) not in links and v in (x, y) and {x, y} <= set(bag.columns):
                links[x, y] = bag.select(F.col(x).alias("src"), F.col(y).alias("dst")).distinct()
    for x, y in loose.links:
        if (x, y) not in links:
            links[x, y] = final.select(F.col(x).alias("src"), F.col(y).alias("dst")).distinct()
    return replace(loose, slots={v: out[v] for v in loose.slots}, links={p: links[p] for p in loose.links}, status="tight")


def raw_graph(db: GraphDB, q: PathQuery, tables: Tables) -> AnswerGraph:
    """All links between candidates, not pruned.  Where pairs are costly (descendants, paths, comparisons) candidates are
    reduced by a spanning forest first; plain edges are read as they are."""
    merged = merge_parallel(q)
    if all(e.kind in ("child", "feature") for e in q.edges):
        slots = {v: seed_slot(db, q, v) for v in q.vars}
    else:
        base = build_tree(db, q.without(orders=True), choose_spanning(q, pair_sizes(db, q)), tables=tables)
        slots = tables.save_all({v: base.slots[v] for v in q.vars})
    links = Lazy({p: partial(pairs_all, db, edges, slots[p[0]], slots[p[1]]) for p, edges in merged.items()})
    return AnswerGraph(db.spark, q, {v: df.select("node_id") for v, df in slots.items()}, links, "loose", db)


@dataclass(frozen=True)
class Compared:
    """Two neighbours of a hub, in a query that is a tree but for comparisons and orders of the two."""

    tree: PathQuery
    hub: str
    ends: tuple[str, str]
    tests: tuple[Test, ...]

    def sides(self, end: str, k: int) -> tuple[str, str]:
        """The columns that a test compares: this end's, the other one's."""
        return (f"_left{k}", f"_right{k}") if self.tests[k].x == end else (f"_right{k}", f"_left{k}")


def compared_neighbours(q: PathQuery) -> Compared | None:
    """None where the query has another form, or more tests than one `!=` and one inequality or order."""
    compared, orders = tests_of(q)
    tests = [t for found in compared.values() for t in found] + orders
    if len({frozenset((t.x, t.y)) for t in tests}) != 1 or len({t.op == "!=" for t in tests}) != len(tests):
        return None
    a, b = tests[0].x, tests[0].y
    tree = replace(q, edges=tuple(e for e in q.edges if e.kind != "value" or e.arg.startswith("= ")), orders=())
    shape = classify_query(tree)
    near = {v: {w for e in tree.edges if v in (e.x, e.y) for w in (e.x, e.y)} - {v} for v in (a, b)}
    hub = sorted(near[a] & near[b])
    return Compared(tree, hub[0], (a, b), tuple(tests)) if shape.forest and len(shape.components) == 1 and hub else None


def with_partner(c: Compared, end: str, rows: DataFrame, others: DataFrame, tables: Tables) -> DataFrame:
    """Links (hub, end, values) for which the hub has a link to the other end that meets all tests.  No pairs: of the others,
    the farthest value of the inequality decides, and with a `!=` the farthest one of each of two different values."""
    by_op = {t.op == "!=": k for k, t in enumerate(c.tests)}
    far, best, holds = F.lit(0), F.max, lambda bound: F.col(bound).isNotNull()
    if (k := by_op.get(False)) is not None:
        own, other = c.sides(end, k)
        below, op = c.tests[k].x == end, c.tests[k].op
        far, best = F.col(other), F.max if below else F.min
        holds = lambda bound: F.expr(f"{own} {op} {bound}" if below else f"{bound} {op} {own}")
    if (k := by_op.get(True)) is None:
        return rows.join(others.groupBy(c.hub).agg(best(far).alias("_far")), c.hub).where(holds("_far")).drop("_far")
    mine, theirs = c.sides(end, k)
    values = sorting(tables.save(others.groupBy(c.hub, F.col(theirs).alias("_value")).agg(best(far).alias("_far")), f"values-{end}"))
    first = values.groupBy(c.hub).agg(best(F.struct("_far", "_value")).alias("_first"))
    second = values.join(first, c.hub).where("_value != _first._value").groupBy(c.hub).agg(best("_far").alias("_second"))
    bounds = first.select(c.hub, "_first._far", "_first._value").join(second, c.hub, "left")
    met = (F.expr(f"{mine} != _value") & holds("_far")) | holds("_second")
    return rows.join(bounds, c.hub).where(met).drop("_far", "_value", "_second")


def build_compared(db: GraphDB, q: PathQuery, c: Compared) -> AnswerGraph:
    """The tight graph: the tree's, its links from the hub to the two ends that have a partner, and from there outwards what
    they still hold.  Pairs of the two ends are links, made only when asked for."""
    tables, merged = Tables(db.spark, "compared"), merge_parallel(c.tree)
    base = build_tree(db, c.tree, tables=tables)
    own = {v: next(p for p in merged if set(p) == {c.hub, v}) for v in c.ends}
    raw = tables.save_all({v: link_columns(base.links, *p) for v, p in own.items()})
    valued = {v: sorting(df) for v, df in raw.items()}
    for k, t in enumerate(c.tests):
        texts = t.sides(db, {v: df.select(F.col(v).alias("node_id")) for v, df in raw.items()}) if t.op == "!=" and t.attr == "text" else None
        for end, v in enumerate((t.x, t.y)):
            source, attr = (db.intervals, ("last_pre", "pre")[end]) if t.attr is None else (db.nodes, t.attr)
            side = texts[end] if texts else source.where(F.col(attr).isNotNull()).select(F.col("node_id").alias(v), F.col(attr).alias(("left", "right")[end]))
            valued[v] = valued[v].join(side.withColumnRenamed(("left", "right")[end], c.sides(v, k)[0]), v)
    valued = {v: sorting(df) for v, df in tables.save_all(valued).items()}
    (a, rows_a), (b, rows_b) = valued.items()
    kept = tables.save_all({a: with_partner(c, a, rows_a, rows_b, tables), b: with_partner(c, b, rows_b, rows_a, tables)})
    kept = {v: sorting(df) for v, df in kept.items()}

    def slot(v: str, ids: DataFrame) -> DataFrame:  # with positions on sequences
        return seed_slot(db, c.tree, v).join(ids, "node_id", "left_semi")

    alive = {v: kept[v].select(F.col(v).alias("node_id")).distinct() for v in c.ends}
    alive[c.hub] = kept[a].select(F.col(c.hub).alias("node_id")).distinct()
    walk = [step for step in tree_walk(c.tree, list(merged), [c.hub]) if step[2] not in own.values()]
    settled = tables.save_all({f"settle-{v}": slot(v, alive[v]) for v in dict.fromkeys(parent for parent, _, _ in walk) if v in alive})
    settled = {name.removeprefix("settle-"): df for name, df in settled.items()}
    for parent, child, p in walk:
        settled[child] = tables.save(semi_all(db, merged[p], slot(child, base.slots[child]), settled[parent], p[0] == child), f"settle-{child}")

    def pairs(x: str, y: str) -> DataFrame:
        sizes = [df.groupBy(c.hub).agg(F.count("*").cast("double").alias(name)) for df, name in ((kept[a], "_a"), (kept[b], "_b"))]
        shares = sizes[0].join(sizes[1], c.hub).select(c.hub, F.least("_a", F.ceil(F.col("_a") * F.col("_b") / HUB_PAIRS)).cast("int").alias("_shares"))
        dealt = kept[a].join(shares, c.hub).withColumn("_share", F.pmod(F.xxhash64(a), F.col("_shares")).cast("int")).drop("_shares")
        copied = kept[b].join(shares, c.hub).withColumn("_share", F.explode(F.sequence(F.lit(0), F.col("_shares") - 1))).drop("_shares")
        rows = dealt.hint("merge").join(copied, [c.hub, "_share"])
        for k, t in enumerate(c.tests):
            rows = rows.where(f"_left{k} {t.op} _right{k}")
        rows = rows.select(F.col(x).alias("src"), F.col(y).alias("dst"))
        one_hub = any(df.groupBy(v).count().where("count > 1").isEmpty() for v, df in kept.items())  # for each pair
        return rows if one_hub else rows.distinct()

    links = Lazy()
    for p in merge_parallel(q):
        if p in own.values():
            v = next(v for v in own if own[v] == p)
            links[p] = kept[v].select(F.col(p[0]).alias("src"), F.col(p[1]).alias("dst"))
        else:
            links[p] = partial(pairs_all, db, merged[p], settled[p[0]], settled[p[1]]) if p in merged else partial(pairs, *p)
    slots = {v: alive[v] if v in alive else settled[v].select("node_id") for v in q.vars}
    return AnswerGraph(db.spark, q, slots, links, "tight", db)


def build_exact(db: GraphDB, q: PathQuery, method: str = "auto", budget_rows: int | None = None) -> AnswerGraph:
    """The tight graph of any query: `bags` (default) by bags of a tree decomposition, unless the query is a tree but for
    comparisons of two neighbours of a variable; `join` lists the answers once, `condition` pins cut variables of the pruned
    loose graph."""
    q = q.with_value_edges()
    if method == "auto" and (c := compared_neighbours(q)):
        return build_compared(db, q, c)
    if method == "condition" and not q.orders and not any(e.x == e.y for e in q.edges):
        loose = build_loose(db, q)
        if any(df.isEmpty() for df in loose.slots.values()):
            return empty_graph(db.spark, q, db)
        return pinned_reduction(loose, cut_variables(q) or [q.vars[0]], budget_rows)
    raw = raw_graph(db, q, Tables(db.spark, "raw"))
    return exact_by_join(raw, budget_rows) if method == "join" else exact_by_bags(raw, budget_rows, raw=True)


# acyclic queries on sequences

def rigid_blocks(q: PathQuery) -> tuple[dict[str, tuple[int, int]], list[tuple[int, int, int]]] | None:
    """Variables tied by neighbouring positions move together: for each its block and its distance from the block's least
    one, and for each descendant edge (block, block, by how much the second must be beyond the first).  None where
    distances contradict one another."""
    near: dict[str, list[tuple[str, int]]] = {v: [] for v in q.vars}
    for e in q.edges:
        if e.kind != "descendant":
            near[e.x].append((e.y, 1))
            near[e.y].append((e.x, -1))
    place: dict[str, tuple[int, int]] = {}
    for k, v in enumerate(q.vars):
        if v in place:
            continue
        own, todo = {v: 0}, [v]
        while todo:
            u = todo.pop()
            for w, step in near[u]:
                if w not in own:
                    own[w] = own[u] + step
                    todo.append(w)
                elif own[w] != own[u] + step:
                    return None
        place |= {u: (k, at - min(own.values())) for u, at in own.items()}
    beyond = []
    for e in q.edges:
        if e.kind == "descendant":
            (a, x), (b, y) = place[e.x], place[e.y]
            if a != b:
                beyond.append((a, b, x + 1 - y))
            elif y <= x:
                return None
    return place, beyond


class _Least:
    """Least solutions on sequences.

    Child, feature and descendant constraints on positions are closed under taking the smaller of two solutions in each
    variable.  So lower bounds that are raised until all constraints hold are a solution, the least one, and there is none
    if a variable runs out of candidates.  Variables at fixed distances are one block.  A bound is raised by one equi-join on
    (sequence, position) with a table of the next place of each block, so no sequence and no pair of its candidates is ever
    held together.  These tables have a row a position or a sequence and compress so well that the size of their files would
    have them broadcast: joins with them are told to sort.
    """

    def __init__(self, db: GraphDB, place: dict[str, tuple[int, int]], beyond: list[tuple[int, int, int]], slots: dict[str, DataFrame], tables: Tables):
        self.db, self.place, self.beyond, self.tables = db, place, beyond, tables
        blocks = sorted({k for k, _ in place.values()})
        self.col = {k: f"b{k}" for k in blocks}
        size = {k: sum(b == k for b, _ in place.values()) for k in blocks}
        marks = reduce(DataFrame.unionByName, [df.select("seq_id", (F.col("pos") - place[v][1]).alias("pos"), F.lit(place[v][0]).alias("block")) for v, df in slots.items()])
        marks = marks.groupBy("seq_id", "pos", "block").agg(F.count("*").alias("n"))  # a place of a block: all of its variables fit
        marks = marks.where(reduce(lambda a, k: a | ((F.col("block") == k) & (F.col("n") == size[k])), blocks, F.lit(False)))
        marks = marks.groupBy("seq_id", "pos").agg(*[F.max(F.when(F.col("block") == k, F.col("pos"))).alias(f"at_{c}") for k, c in self.col.items()])
        marks = tables.save(marks, "places")
        line = W.partitionBy("seq_id").orderBy(F.desc("pos")).rowsBetween(W.unboundedPreceding, 0)
        rows = db.positions.select("seq_id", "pos").join(marks.hint("merge"), ["seq_id", "pos"], "left").join(marks.select("seq_id").distinct().hint("merge"), "seq_id", "left_semi")
        self.next = tables.save(rows.select("seq_id", "pos", *[F.last(f"at_{c}", ignorenulls=True).over(line).alias(f"next_{c}") for c in self.col.values()]), "next")
        first = marks.groupBy("seq_id").agg(*[F.min(f"at_{c}").alias(c) for c in self.col.values()]).na.drop()
        self.first = tables.save(first, "first")  # sequences with a place for each block

    def _pinned(self, var: str, pin: str):
        """Block and place that a pinned variable asks for, as columns."""
        block = reduce(lambda a, vk: a.when(F.col(var) == vk[0], F.lit(vk[1][0])), self.place.items(), F.when(F.lit(False), F.lit(0)))
        place = reduce(lambda a, vk: a.when(F.col(var) == vk[0], F.col(pin) - vk[1][1]), self.place.items(), F.when(F.lit(False), F.lit(0).cast("long")))
        return block, place

    def _raised(self, rows: DataFrame, k: int, least) -> DataFrame:
        """The bound of a block raised to its next place from `least` on; rows without one, or whose pin it passes, go."""
        c = self.col[k]
        look = self.next.select("seq_id", F.col("pos").alias("_at"), F.col(f"next_{c}").alias("_next")).hint("merge")
        rows = rows.withColumn("_at", F.greatest(F.col(c), least)).join(look, ["seq_id", "_at"]).where("_next IS NOT NULL")
        rows = rows.withColumns({"raised": F.col("raised") | (F.col("_next") > F.col(c)), c: F.col("_next")}).drop("_at", "_next")
        passed = [F.coalesce((F.col(f"_block{i}") == k) & (F.col(c) > F.col(f"_place{i}")), F.lit(False)) for i in (1, 2)]
        return rows.where(~passed[0] & ~passed[1])

    def alive(self, pins: DataFrame) -> DataFrame:
        """The pins (seq_id, var, pin, var2, pin2, further columns) that some solution agrees with."""
        names = pins.columns
        (block1, place1), (block2, place2) = self._pinned("var", "pin"), self._pinned("var2", "pin2")
        rows = pins.withColumns({"_block1": block1, "_place1": place1, "_block2": block2, "_place2": place2}).join(self.first.hint("merge"), "seq_id")
        rows = rows.where(F.coalesce((F.col("_block1") != F.col("_block2")) | (F.col("_place1") == F.col("_place2")), F.lit(True)))
        rows = rows.withColumn("raised", F.lit(False))
        for k, c in self.col.items():  # bounds begin at the pins, which must be places of their blocks
            rows = rows.withColumn(c, F.when(F.col("_block1") == k, F.greatest(c, "_place1")).when(F.col("_block2") == k, F.greatest(c, "_place2")).otherwise(F.col(c)))
            rows = self._raised(rows, k, F.col(c))
        if not self.beyond:
            return rows.select(*names)
        done = None
        while True:
            rows = rows.withColumn("raised", F.lit(False))
            for a, b, by in self.beyond * 2:
                rows = self._raised(rows, b, F.col(self.col[a]) + by)
            rows = self.tables.save(rows, "bounds")
            still = rows.where(~F.col("raised")).select(*names)
            done = still if done is None else done.unionByName(still)
            rows = rows.where("raised")
            if rows.isEmpty():
                return done


def _least(db: GraphDB, q: PathQuery, tables: Tables) -> tuple[_Least, dict[str, DataFrame]] | None:
    if (blocks := rigid_blocks(q)) is None:
        return None
    slots = {v: seed_slot(db, q, v) for v in q.vars}
    for e in q.edges:  # features are conditions on the ends alone
        if e.kind == "feature" and e.arg != db.only_feature:
            ends = db.edges.where(F.col("feature") == e.arg)
            for v, c in ((e.x, "src"), (e.y, "dst")):
                slots[v] = slots[v].join(ends.select(F.col(c).alias("node_id")), "node_id", "left_semi")
    slots = tables.save_all(slots)
    return _Least(db, *blocks, slots, tables), slots


def build_dag_on_sequences(db: GraphDB, q: PathQuery) -> AnswerGraph:
    """Simple acyclic queries on sequence databases, in polynomial time: a candidate (or a link) is in an answer exactly if
    the least solution with it pinned exists.  All pins go through the rounds together; links only when asked for."""
    parts = classify_query(q).components
    if len(parts) > 1:
        from .reduce import combined

        return combined(db, q, [build_dag_on_sequences(db, q.part(p)) for p in parts])
    tables = Tables(db.spark, "least")
    if (made := _least(db, q, tables)) is None:
        return empty_graph(db.spark, q, db)
    least, base = made
    none = {"var2": F.lit(None).cast("string"), "pin2": F.lit(None).cast("long")}
    pins = [df.select("seq_id", F.lit(v).alias("var"), F.col("pos").alias("pin"), "node_id").withColumns(none) for v, df in base.items()]
    alive = tables.save(least.alive(reduce(DataFrame.unionByName, pins)), "alive")
    slots = {v: alive.where(F.col("var") == v).select("node_id", "seq_id", F.col("pin").alias("pos")) for v in q.vars}

    def kept_links(x: str, y: str) -> DataFrame:
        edges = merge_parallel(q)[x, y]
        found = pairs_all(db, edges, slots[x].hint("merge"), slots[y].hint("merge"))
        if least.place[x][0] == least.place[y][0]:  # at a fixed distance: a candidate's own solution is the link's
            return found
        a = slots[x].select(F.col("node_id").alias("src"), "seq_id", F.col("pos").alias("pin"))
        b = slots[y].select(F.col("node_id").alias("dst"), F.col("pos").alias("pin2"))
        own = found.join(a.hint("merge"), "src").join(b.hint("merge"), "dst").select("seq_id", F.lit(x).alias("var"), "pin", F.lit(y).alias("var2"), "pin2", "src", "dst")
        return least.alive(own).select("src", "dst")

    links = Lazy({p: partial(kept_links, *p) for p in merge_parallel(q)})
    return AnswerGraph(db.spark, q, {v: df.select("node_id") for v, df in slots.items()}, links, "tight", db)


def solvable_on_sequences(db: GraphDB, q: PathQuery) -> bool:
    """Whether some sequence has a solution: least solutions without pins, a row for each sequence."""
    tables = Tables(db.spark, "least")
    if (made := _least(db, q, tables)) is None:
        return False
    least = made[0]
    nothing = {"var": "string", "pin": "long", "var2": "string", "pin2": "long"}
    pins = least.first.select("seq_id", *[F.lit(None).cast(t).alias(c) for c, t in nothing.items()])
    return not least.alive(pins).isEmpty()
