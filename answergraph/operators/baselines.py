"""What answer graphs are compared with: flat joins, their projections, nested groups and object assignments."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import GraphDB
from ..plans.classify import merge_parallel
from ..plans.query import PathQuery
from ..storage import Tables
from .general import build_loose
from .graph import AnswerGraph
from .reduce import pairs_all, seed_slot


def flat(db: GraphDB, q: PathQuery) -> DataFrame:
    """All answers, a row each, by joining the pairs of every edge: no reduction beforehand, n^q rows at worst."""
    q = q.with_value_edges()
    slots = {v: seed_slot(db, q, v) for v in q.vars}
    links = {p: pairs_all(db, edges, slots[p[0]], slots[p[1]]) for p, edges in merge_parallel(q).items()}
    return AnswerGraph(db.spark, q, slots, links, "loose", db).answers()


def flat_projected(db: GraphDB, q: PathQuery) -> AnswerGraph:
    """The tight graph by its definition: list all answers, project them to slots and links."""
    rows = Tables(db.spark, "flat").save(flat(db, q), "answers")
    slots = {v: rows.select(F.col(v).alias("node_id")).distinct() for v in q.vars if v not in q.hidden}
    links = {(e.x, e.y): rows.select(F.col(e.x).alias("src"), F.col(e.y).alias("dst")).distinct() for e in q.edges if not {e.x, e.y} & q.hidden}
    return AnswerGraph(db.spark, q, slots, links, "tight", db)


def nested_group(db: GraphDB, q: PathQuery, root: str) -> DataFrame:
    """Answers grouped under their root: each other variable's nodes as an array; shared parts are repeated."""
    rows = flat(db, q)
    return rows.groupBy(root).agg(*[F.sort_array(F.collect_set(v)).alias(v) for v in q.vars if v != root])


def assignments(db: GraphDB, q: PathQuery) -> DataFrame:
    """Each answer as one object of variable bindings."""
    return flat(db, q).select(F.struct(*q.vars).alias("assignment"))


def spanning_only(db: GraphDB, q: PathQuery, spanning: list[tuple[str, str]] | None = None) -> AnswerGraph:
    return build_loose(db, q, spanning, prune="none")


def arc_consistency(db: GraphDB, q: PathQuery) -> AnswerGraph:
    return build_loose(db, q, method="ac")
