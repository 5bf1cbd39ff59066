"""Connected components of an edge table, distributed: alternating star contractions, lineage cut by written tables."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Scratch


def _lowest(edges: DataFrame) -> DataFrame:
    """Edges u-v with u's smallest neighbour (u itself counts).  The minimum is combined before the shuffle, and the
    join may be split where one u is hot, so no task needs all edges of a node."""
    low = edges.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
    return edges.join(low, "u")


def _turn(edges: DataFrame) -> DataFrame:
    both = edges.unionByName(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    large = _lowest(both).where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).where("u <> v").distinct()
    down = _lowest(large)  # here every v < u
    out = down.select(F.col("v").alias("u"), F.col("m").alias("v")).unionByName(down.select("u", F.col("m").alias("v")))
    return out.where("u <> v").distinct()


def connected_components(edges: DataFrame, scratch: Scratch) -> DataFrame:
    """(u, v) long pairs in, (id, component) out: every id on an edge with the smallest id reachable from it.

    Loops and repeated edges are harmless; rounds grow with the logarithm of the longest path; an empty
    edge table gives an empty result.
    """
    now = scratch.save(
        edges.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).where("u <> v").distinct(), "edges"
    )

    def mark(df: DataFrame):
        return tuple(df.agg(F.count("*"), F.sum(F.expr("xxhash64(u, v) % 1000000007"))).first())

    was = mark(now)
    while was[0]:
        then = scratch.save(_turn(now), "stars")
        is_now = mark(then)
        scratch.drop(now)
        now, same, was = then, is_now == was, is_now
        if same:
            break
    return now.select(F.col("u").alias("id"), F.col("v").alias("component")).unionByName(
        now.select(F.col("v").alias("id"), F.col("v").alias("component")).distinct()
    )


def distinct_nodes(classes: DataFrame, scratch: Scratch, key: list[str]) -> DataFrame:
    """Classes with their smallest id in `rep`, made a node id: a class that shares it with another one (rows that repeat
    an id) gets a hash of its key instead."""
    shared = scratch.save(classes.groupBy("rep").agg(F.count("*").alias("n")).where("n > 1").select("rep", F.lit(True).alias("_shared")), "shared")
    return classes.join(shared, "rep", "left").withColumn("rep", F.when(F.col("_shared"), F.xxhash64(F.lit("node"), *key)).otherwise(F.col("rep"))).drop("_shared")
