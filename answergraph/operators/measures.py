"""Sizes, bounds, sharing and looseness of answer graphs."""

from __future__ import annotations

import math
import time

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import GraphDB
from ..plans.classify import classify_problem, merge_parallel
from ..plans.query import PathQuery
from ..storage import Tables
from . import axes
from .graph import AnswerGraph


def sizes(g: AnswerGraph) -> DataFrame:
    """A row for each slot and each link set: part, n."""
    slots = g.candidates().groupBy(F.concat(F.lit("slot "), "var").alias("part")).agg(F.count("*").alias("n"))
    return slots.unionByName(g.link_rows().groupBy(F.concat_ws(" ", F.lit("link"), "src_var", "dst_var").alias("part")).agg(F.count("*").alias("n")))


def total_size(g: AnswerGraph) -> int:
    return sizes(g).agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]


def database_weight(db: GraphDB) -> int:
    """A node weighs 1 and its labels; an edge 1."""
    return db.nodes.count() + db.labels.select("node_id", "label").distinct().count() + db.edges.count()


def parameters(db: GraphDB, q: PathQuery) -> dict[str, int]:
    """q, e of the query, n and edges of the database, and a: the most ancestors of a node, from positions or lists where
    they exist, else from the closure (n * a pairs)."""
    out = {"q": len(q.vars), "e": len(q.edges), "n": db.nodes.count(), "edges": db.edges.count()}
    if db.kind == "S" and db.positions is not None:
        out["a"] = db.positions.groupBy("seq_id").count().agg(F.max("count")).first()[0] - 1
    elif db.ancestors is not None:
        out["a"] = db.ancestors.agg(F.max(F.size("anc"))).first()[0]
    else:
        nodes = db.nodes.select("node_id")
        out["a"] = axes.closure_pairs(db, nodes, nodes).groupBy("dst").agg(F.count("*").alias("n")).agg(F.coalesce(F.max("n"), F.lit(0))).first()[0]
    return out


def weights(db: GraphDB, q: PathQuery) -> DataFrame:
    """part, weight of the query and of the database."""
    return db.spark.createDataFrame([("query", q.weight()), ("database", database_weight(db))], "part string, weight long")


def work(db: GraphDB, q: PathQuery) -> DataFrame:
    """var, labelled (nodes that pass the label tests), risen, settled and dead (labelled but in no answer) of a connected
    tree query: what each sweep looked at and left."""
    from .reduce import build_tree, rise, seed_slot, tree_walk

    merged = merge_parallel(q)
    walk = tree_walk(q, list(merged))
    seeds = {v: seed_slot(db, q, v) for v in q.vars}
    risen, final = rise(db, walk, merged, seeds, Tables(db.spark, "work")), build_tree(db, q).slots
    out = None
    for v in q.vars:
        row = None
        for name, df in (("labelled", seeds[v]), ("risen", risen[v]), ("settled", final[v])):
            one = df.agg(F.count("*").alias(name))
            row = one if row is None else row.crossJoin(one)  # a row each
        row = row.select(F.lit(v).alias("var"), "*", (F.col("labelled") - F.col("settled")).alias("dead"))
        out = row if out is None else out.unionByName(row)
    return out


def within_bounds(g: AnswerGraph, db: GraphDB, q: PathQuery) -> DataFrame:
    """Candidates against q*n, links against e*n*a (or e*n^2 where a is not known)."""
    p = parameters(db, q)
    limit = p["e"] * p["n"] * min(p.get("a", p["n"]), p["n"])
    rows = [("candidates", g.candidates().count(), p["q"] * p["n"]), ("links", g.link_rows().count(), limit)]
    return g.spark.createDataFrame([(a, n, b, n <= b) for a, n, b in rows], "part string, n long, bound long, holds boolean")


def sharing_factor(g: AnswerGraph) -> DataFrame:
    """Cells of the flat answer table over the size of the graph."""
    answers = g.count_answers().select(F.col("n_answers").cast("long").alias("n_answers"))
    return answers.withColumn("size", F.lit(total_size(g))).withColumn("factor", F.round(F.col("n_answers") * len(g.slots) / F.col("size"), 6))


def looseness(loose: AnswerGraph, tight: AnswerGraph) -> DataFrame:
    """part, n_loose, n_tight, surplus by slot and link set."""
    a, b = sizes(loose).withColumnRenamed("n", "n_loose"), sizes(tight).withColumnRenamed("n", "n_tight")
    rows = a.join(b, "part", "left").withColumn("n_tight", F.coalesce("n_tight", F.lit(0)))
    return rows.withColumn("surplus", F.col("n_loose") - F.col("n_tight"))


def is_complete(g: AnswerGraph, answers: DataFrame) -> bool:
    """Every given answer is an instantiation of the graph."""
    return answers.join(g.is_instantiation(answers), answers.columns, "left_anti").isEmpty()


def chain_answers(n: int, q: int) -> int:
    return math.comb(n, q)


def timed(db: GraphDB, q: PathQuery, build) -> dict:
    """Predicted class beside measured seconds of building and of the first answers."""
    start = time.perf_counter()
    g = build(db, q).materialise()
    built = time.perf_counter()
    g.answers(limit=10).collect()
    problem = classify_problem(q, db.kind)
    return {"class": problem.name, "bound": problem.bound, "build_s": built - start, "first_answers_s": time.perf_counter() - built}
