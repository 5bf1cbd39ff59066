"""Tight answer graphs of sequence and tree queries by two sweeps of semi-joins.

Rise: from the leaves, a node stays a candidate if every child variable has a fitting partner.  Settle: from the
root, it stays if its parent variable has one.  Slots that later steps build on are written; those of leaves, and all
links, are planned when they are asked for.
"""

from __future__ import annotations

from functools import partial

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import GraphDB
from ..plans.classify import classify_query, merge_parallel
from ..plans.query import Edge, PathQuery
from ..storage import Tables, sorting
from . import axes
from .graph import AnswerGraph, Lazy, empty_graph
from .ordering import bounded_links


def seed_slot(db: GraphDB, q: PathQuery, var: str) -> DataFrame:
    """Nodes that meet the labelling constraints; the label filter reaches the scan.  On sequences with their positions."""
    labels = q.labels_of(var)
    on_sequence = db.kind == "S" and db.positions is not None
    keep = ["node_id", "seq_id", "pos"] if on_sequence else ["node_id"]
    if not labels:
        slot = (db.positions if on_sequence else db.nodes).select(*keep)
    else:
        source = db.labels if not on_sequence or "pos" in db.labels.columns else db.labels.join(db.positions, "node_id")
        hits = source.where(F.col("label").isin(labels))
        slot = hits.groupBy(*keep).agg(F.countDistinct("label").alias("k")).where(F.col("k") == len(labels)).select(*keep) if len(labels) > 1 else hits.select(*keep).distinct()
    for v, text in q.texts:
        if v == var:
            slot = slot.join(db.nodes.where(F.contains("text", F.lit(text))).select("node_id"), "node_id", "left_semi")
    if db.base and var in db.base:
        slot = slot.join(db.base[var].select("node_id"), "node_id", "left_semi")
    return slot


def semi_all(db: GraphDB, edges: list[Edge], slot: DataFrame, known: DataFrame, up: bool) -> DataFrame:
    """Members of a slot with a partner in `known` by all constraints of the pair; several at once need pairs."""
    slot, known = sorting(slot), sorting(known)
    if len(edges) == 1:
        return axes.semi(db, edges[0], slot, known, up)
    both = pairs_all(db, edges, *((slot, known) if up else (known, slot)))
    return slot.join(both.select(F.col("src" if up else "dst").alias("node_id")).distinct(), "node_id", "left_semi")


def pairs_all(db: GraphDB, edges: list[Edge], upper: DataFrame, lower: DataFrame) -> DataFrame:
    upper, lower = sorting(upper), sorting(lower)
    out = axes.pairs(db, edges[0], upper, lower)
    for e in edges[1:]:
        out = out.join(axes.pairs(db, e, upper, lower), ["src", "dst"], "left_semi")
    return out


def tree_walk(q: PathQuery, pairs: list[tuple[str, str]], seeds: list[str] = ()) -> list[tuple[str, str, tuple[str, str]]]:
    """(parent, child, pair) outwards from a root of each part; edges may be walked against their direction."""
    out, seen = [], set()
    for root in [*seeds, *classify_query(q).roots, *q.vars]:
        if root in seen:
            continue
        seen.add(root)
        todo = [root]
        while todo:
            v = todo.pop(0)
            for p in pairs:
                if v in p and (w := p[1] if v == p[0] else p[0]) not in seen:
                    seen.add(w)
                    out.append((v, w, p))
                    todo.append(w)
    return out


def build_tree(db: GraphDB, q: PathQuery, pairs: list[tuple[str, str]] | None = None, strategy: str = "reduce", tables: Tables | None = None) -> AnswerGraph:
    """The tight graph of a query without undirected cycles (`pairs`: a spanning forest of one that has some).

    `reduce` sweeps the whole tree twice; `paths` fills one root-to-leaf path after another, with what is alive at
    junctions, and then prunes by supports.
    """
    parts = classify_query(q).components
    if len(parts) > 1:
        return combined(db, q, [build_tree(db, q.part(p), None if pairs is None else [x for x in pairs if x[0] in p], strategy, tables) for p in parts])
    merged = merge_parallel(q)
    pairs = list(merged) if pairs is None else pairs
    walk = tree_walk(q, pairs)
    tables = tables or Tables(db.spark, "reduce")
    slots = {v: seed_slot(db, q, v) for v in q.vars}
    if strategy == "paths":
        return build_paths(db, q, pairs, walk, slots, merged)
    risen = rise(db, walk, merged, slots, tables)
    inner = {parent for parent, _, _ in walk}
    settled, lazy = dict(risen), {}
    for parent, child, p in walk:
        settle = partial(semi_all, db, merged[p], risen[child], settled[parent], p[0] == child)
        if child in inner:
            settled[child] = tables.save(settle(), f"settle-{child}")
        else:
            lazy[child] = settle
    only = lambda make: make().select("node_id")
    found = Lazy({v: partial(only, lazy[v]) if v in lazy else settled[v].select("node_id") for v in q.vars})
    # a settled parent and a risen child that fit are in an answer together: leaves need not be settled for their links
    links = Lazy({p: partial(pairs_all, db, merged[p], settled[p[0]], settled[p[1]]) for p in pairs})
    graph = AnswerGraph(db.spark, q, found, links, "tight", db)
    return bounded_links(graph) if q.orders else graph


def rise(db: GraphDB, walk: list, merged: dict, slots: dict[str, DataFrame], tables: Tables) -> dict[str, DataFrame]:
    """Slots after the upward sweep; those with children are written once all of their children have been met."""
    slots = dict(slots)
    waiting = {parent: sum(p == parent for p, _, _ in walk) for parent, _, _ in walk}
    for parent, child, p in reversed(walk):
        slots[parent] = semi_all(db, merged[p], slots[parent], slots[child], p[0] == parent)
        waiting[parent] -= 1
        if not waiting[parent]:
            slots[parent] = tables.save(slots[parent], f"rise-{parent}")
    return slots


def combined(db: GraphDB, q: PathQuery, graphs: list[AnswerGraph]) -> AnswerGraph:
    """Parts that no constraint ties.  If one has no answer, the whole query has none."""
    for g in graphs:  # a tight graph is empty in all slots or in none
        if any(g.slots[v].isEmpty() for v in ([next(iter(g.slots))] if g.status == "tight" else g.slots)):
            return empty_graph(db.spark, q, db)
    slots, links, metrics = Lazy(), Lazy(), {}
    for g in graphs:
        slots, links, metrics = slots | g.slots, links | g.links, metrics | g.metrics
    return AnswerGraph(db.spark, q, slots, links, "tight" if all(g.status == "tight" for g in graphs) else "loose", db, metrics)


def build_paths(db, q, pairs, walk, slots, merged) -> AnswerGraph:
    from .support import prune_supports

    above = {child: (parent, p) for parent, child, p in walk}
    inner = {parent for parent, _, _ in walk}
    filled: dict[str, DataFrame] = {}
    for leaf in [v for v in q.vars if v not in inner]:
        path = [leaf]
        while path[-1] in above and path[-1] not in filled:
            path.append(above[path[-1]][0])
        # upwards to the root or to a junction that is filled: only its live candidates are used
        for v in path:
            filled.setdefault(v, slots[v])
        for child, parent in zip(path, path[1:]):
            filled[parent] = semi_all(db, merged[above[child][1]], filled[parent], filled[child], above[child][1][0] == parent)
        for parent, child in reversed(list(zip(path[1:], path))):
            filled[child] = semi_all(db, merged[above[child][1]], filled[child], filled[parent], above[child][1][0] == child)
    links = {p: pairs_all(db, merged[p], filled[p[0]], filled[p[1]]) for p in pairs}
    return prune_supports(AnswerGraph(db.spark, q, {v: filled[v].select("node_id") for v in q.vars}, links, "loose", db), "both", status="tight")
