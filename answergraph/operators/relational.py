"""Relational operators around answer graphs that Spark has no single word for, as compositions of its own."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .graph import AnswerGraph


def as_of(left: DataFrame, right: DataFrame, by: list[str], time: str, value: str, name: str) -> DataFrame:
    """Each left row with `value` of the last right row of its group at or before its time, null if there is none.

    One running window over both sides instead of a range join; of right rows at one time the highest value counts.
    """
    keep = left.columns
    a = left.select(F.struct(*keep).alias("row"), *by, F.col(time).alias("at"), F.lit(None).cast(right.schema[value].dataType).alias("value"), F.lit(1).alias("side"))
    b = right.select(F.lit(None).cast(a.schema["row"].dataType).alias("row"), *by, F.col(time).alias("at"), F.col(value).alias("value"), F.lit(0).alias("side"))
    line = W.partitionBy(*by).orderBy("at", "side", F.asc_nulls_first("value")).rowsBetween(W.unboundedPreceding, 0)
    return a.unionByName(b).withColumn("last", F.last("value", ignorenulls=True).over(line)).where("side = 1").select("row.*", F.col("last").alias(name))


def in_intervals(points: DataFrame, at: str, intervals: DataFrame, begin: str, end: str, width: float) -> DataFrame:
    """Points with the intervals [begin, end) that hold them: an equi-join on bins of `width`, then the exact test.  An
    interval is copied to each bin that it touches."""
    bin_of = lambda c: F.floor(F.col(c) / F.lit(width)).cast("long")
    spread = intervals.where(F.col(begin) < F.col(end)).withColumn("_bin", F.explode(F.sequence(bin_of(begin), bin_of(end))))
    return points.withColumn("_bin", bin_of(at)).join(spread, "_bin").where((F.col(at) >= F.col(begin)) & (F.col(at) < F.col(end))).drop("_bin")


def top_of_groups(df: DataFrame, by: list[str], k: int, *order: Column | str) -> DataFrame:
    """The first k rows of each group; Spark keeps k rows a group before the shuffle where ranks are filtered."""
    rank = F.row_number().over(W.partitionBy(*by).orderBy(*order))
    return df.withColumn("_rank", rank).where(F.col("_rank") <= k).drop("_rank")


def islands(df: DataFrame, by: list[str], order: list[str], same: str) -> DataFrame:
    """Adds `island`: the number, within its group, of the run of rows that share `same`."""
    line = W.partitionBy(*by).orderBy(*order)
    new = F.coalesce((F.lag(same).over(line) != F.col(same)).cast("int"), F.lit(1))
    return df.withColumn("_new", new).withColumn("island", F.sum("_new").over(line)).drop("_new")


def register_views(g: AnswerGraph, prefix: str) -> list[str]:
    """The graph and its database as temporary views for SQL: <prefix>_candidates, _links, _nodes, _edges, _labels."""
    frames = {"candidates": g.candidates(), "links": g.link_rows()}
    if g.db is not None:
        frames |= {"nodes": g.db.nodes, "edges": g.db.edges, "labels": g.db.labels}
    for name, df in frames.items():
        df.createOrReplaceTempView(f"{prefix}_{name}")
    return [f"{prefix}_{name}" for name in frames]
