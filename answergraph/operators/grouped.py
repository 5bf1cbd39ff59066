"""The record-at-a-time walk, sequence by sequence in parallel: another physical strategy for sequence databases whose
sequences each fit a task."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import GraphDB
from ..plans.query import PathQuery
from ..reference import LocalDB, walk_sequence

#: The longest sequence that is handed to one task.
LONGEST = 1_000_000


def walk_sequences(db: GraphDB, q: PathQuery, memo: bool = True, longest: int = LONGEST) -> DataFrame:
    """var, node_id, visits of a sequence query: candidates, and how many (variable, node) pairs its sequence's walk looked
    at (at most variables times nodes with the memo).  Needs sequences of one feature; longer ones than `longest` raise."""
    if db.kind != "S" or db.only_feature is None:
        raise ValueError("walks by group need sequences of one feature")
    wanted, feature = sorted({label for _, label in q.labels}), db.only_feature
    labels = db.labels.where(F.col("label").isin(wanted)).groupBy("node_id").agg(F.collect_set("label").alias("labels"))
    rows = db.positions.join(labels, "node_id", "left").select("seq_id", "pos", "node_id", "labels")
    sizes = db.positions.groupBy("seq_id").agg(F.count("*").alias("n"))
    if not sizes.where(F.col("n") > longest).isEmpty():
        raise ValueError(f"a sequence has more than {longest} nodes")

    def walk(groups: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for g in groups:
            g = g.sort_values("pos")
            nodes = g.node_id.tolist()
            own = [(n, x) for n, xs in zip(nodes, g.labels) if xs is not None for x in xs]
            slots, _, visits = walk_sequence(LocalDB([(a, b, feature) for a, b in zip(nodes, nodes[1:])], own, nodes), q, memo)
            found = [(v, n, visits) for v, ns in slots.items() for n in sorted(ns)]
            yield pd.DataFrame(found, columns=["var", "node_id", "visits"])

    return rows.groupBy("seq_id").applyInPandas(lambda g: next(walk(iter([g]))), "var string, node_id long, visits long")
