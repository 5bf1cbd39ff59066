"""The choice of method by the class of the evaluation problem."""

from __future__ import annotations

from dataclasses import replace

from ..model import GraphDB, proven_acyclic
from ..plans.classify import classify_problem, classify_query, merge_parallel
from ..plans.query import PathQuery
from ..storage import Tables
from .explore import hide
from .general import BudgetExceeded, bags_of, build_dag_on_sequences, build_exact, build_loose, raw_graph, solvable_on_sequences
from .graph import AnswerGraph, empty_graph
from .reduce import build_tree, combined, rise, seed_slot, tree_walk


def explain(db: GraphDB, q: PathQuery) -> dict:
    """The class, its predicted cost and the method that build() takes for each connected part."""
    whole = q.with_value_edges()
    shape, problem = classify_query(whole), classify_problem(q, db.kind)
    pinned = db.kind == "S" and db.positions is not None and shape.simple and classify_query(q).letter == "D" and not q.values and not q.orders
    method = (
        "empty" if problem.decision == "no answers" else "parts" if len(shape.components) > 1 else "sweeps" if shape.forest
        else "pinned sequences" if pinned else "exact within budget"
    )
    return {"class": problem.name, "simple": problem.simple, "bound": problem.bound, "decision": problem.decision, "method": method}


def as_graph(db: GraphDB) -> GraphDB:
    """The database without what its kind promised, for one whose edges turn out to have a cycle."""
    return replace(db, kind="G", positions=None, ancestors=None, intervals=None, depth=None, only_feature=None)


def build(db: GraphDB, q: PathQuery, mode: str = "auto", budget_rows: int | None = None) -> AnswerGraph:
    """The answer graph: tight at every size of input; loose only if a caller asks for it, or names a budget (rows of the
    largest intermediate join) that an exact graph would pass, which raises in mode 'tight'."""
    if q.hidden:
        return hide(build(db, q.without(hidden=True), mode, budget_rows), *sorted(q.hidden))
    plan, whole = explain(db, q)["method"], q.with_value_edges()
    if plan == "empty":
        return empty_graph(db.spark, whole, db) if proven_acyclic(db) else build(as_graph(db), q, mode, budget_rows)
    if plan == "parts":
        return combined(db, whole, [build(db, whole.part(p), mode, budget_rows) for p in classify_query(whole).components])
    if plan == "sweeps":
        return build_tree(db, whole)
    if mode == "loose":
        return build_loose(db, whole)
    if plan == "pinned sequences":
        return build_dag_on_sequences(db, whole)
    try:
        return build_exact(db, whole, budget_rows=budget_rows)
    except BudgetExceeded:
        if mode == "tight":
            raise
        return replace(build_loose(db, whole), metrics={"over_budget": True})


def has_answer(db: GraphDB, q: PathQuery) -> bool:
    """Solvability alone: one upward sweep, or one forward pass over bags that ends at the first empty one; no graph is built."""
    q = q.without(hidden=True)
    plan, whole = explain(db, q)["method"], q.with_value_edges()
    if plan == "empty":
        return not proven_acyclic(db) and has_answer(as_graph(db), q)
    if plan == "parts":
        return all(has_answer(db, whole.part(p)) for p in classify_query(whole).components)
    if plan == "pinned sequences":
        return solvable_on_sequences(db, whole)
    if plan == "sweeps" and not whole.orders:
        merged = merge_parallel(whole)
        walk = tree_walk(whole, list(merged))
        slots = rise(db, walk, merged, {v: seed_slot(db, whole, v) for v in whole.vars}, Tables(db.spark, "solve"))
        return not slots[walk[0][0] if walk else whole.vars[0]].isEmpty()
    if whole.orders:
        return not build(db, q, "tight").slots[whole.vars[0]].isEmpty()
    tables = Tables(db.spark, "solve")
    return bags_of(raw_graph(db, whole, tables), tables, None, stop_if_empty=True, raw=True) is not None
