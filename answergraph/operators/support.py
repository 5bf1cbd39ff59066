"""Support pruning: candidates without a link for one of their query edges die, and with them their links, in waves."""

from __future__ import annotations

from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..storage import Tables
from .graph import AnswerGraph, empty_graph


def isolated(graph: AnswerGraph, direction: str = "both") -> DataFrame:
    """var, node_id of the candidates that lack a link for some edge (down: to a child variable, up: to a parent variable)."""
    out = []
    for (x, y), df in graph.links.items():
        for v, c in ((x, "src"), (y, "dst")):
            if direction == "both" or (direction == "down") == (c == "src"):
                lone = graph.slots[v].join(df.select(F.col(c).alias("node_id")), "node_id", "left_anti")
                out.append(lone.select(F.lit(v).alias("var"), "node_id"))
    return reduce(DataFrame.unionByName, out).distinct() if out else graph.spark.createDataFrame([], "var string, node_id long")


def prune_supports(graph: AnswerGraph, direction: str = "both", status: str | None = None) -> AnswerGraph:
    """Waves until nothing dies; on a tree query, pruned both ways, the result is tight.

    How many links support a candidate, for each query edge and end, is counted once.  A wave takes the dead, follows
    their links to the other ends, and adds these to a table of losses; who has lost all support dies in the next one.
    Slots and links themselves are read again only at the end.
    """
    if not graph.links:
        return replace(graph, status=status or graph.status)
    tables, names, ends = Tables(graph.spark, "support"), list(graph.slots), list(graph.links)
    slots = reduce(DataFrame.unionByName, [df.select(F.lit(k).alias("var"), "node_id") for k, df in enumerate(graph.slots[v] for v in names)])
    links = reduce(DataFrame.unionByName, [
        graph.links[x, y].select(F.lit(k).alias("pair"), F.lit(names.index(x)).alias("x"), F.lit(names.index(y)).alias("y"), "src", "dst") for k, (x, y) in enumerate(ends)
    ])
    slots = tables.save(slots, "slots")
    for end, node in (("x", "src"), ("y", "dst")):  # links must join candidates to begin with
        links = links.join(slots.select(F.col("var").alias(end), F.col("node_id").alias(node)), [end, node], "left_semi")
    links = tables.save(links.select("pair", "x", "y", "src", "dst"), "links")
    sides = [(F.struct("pair", F.lit(0).alias("side"), F.col("x").alias("var"), F.col("src").alias("node_id"))), (F.struct("pair", F.lit(1).alias("side"), F.col("y").alias("var"), F.col("dst").alias("node_id")))]
    key = ["pair", "side", "var", "node_id"]
    counts = tables.save(links.select(F.explode(F.array(*sides)).alias("e")).select("e.*").groupBy(*key).agg(F.count("*").alias("n")), "counts")
    wanted = [(k, side, names.index(v)) for k, p in enumerate(ends) for side, v in enumerate(p) if direction == "both" or (direction == "down") == (side == 0)]
    asked = F.broadcast(graph.spark.createDataFrame(wanted, "pair int, side int, var int"))  # two rows for each query edge
    dead = tables.save(slots.join(asked, "var").join(counts, key, "left_anti").select("var", "node_id").distinct(), "dead")
    waves, gone, lost, spent = 0, None, None, [counts, dead]
    while not dead.isEmpty():
        waves += 1
        gone = dead if gone is None else gone.unionByName(dead)
        of_src = links.join(dead.select(F.col("var").alias("x"), F.col("node_id").alias("src")), ["x", "src"], "left_semi").select(F.col("pair"), F.lit(1).alias("side"), F.col("y").alias("var"), F.col("dst").alias("node_id"))
        of_dst = links.join(dead.select(F.col("var").alias("y"), F.col("node_id").alias("dst")), ["y", "dst"], "left_semi").select(F.col("pair"), F.lit(0).alias("side"), F.col("x").alias("var"), F.col("src").alias("node_id"))
        spent.append(loss := tables.save(of_src.unionByName(of_dst).groupBy(*key).agg(F.count("*").alias("n")), "loss"))
        lost = loss if lost is None else lost.unionByName(loss)
        if waves % 8 == 0:  # keeps the plan small
            lost = tables.save(lost.groupBy(*key).agg(F.sum("n").alias("n")), "losses")
            gone = tables.save(gone, "gone")
            spent += [lost, gone]
        sums = lost.join(loss.select(*key), key, "left_semi").groupBy(*key).agg(F.sum("n").alias("lost"))
        empty = sums.join(counts, key).where("lost >= n").join(asked, ["pair", "side", "var"], "left_semi").select("var", "node_id").distinct()
        spent.append(dead := tables.save(empty.join(gone, ["var", "node_id"], "left_anti"), "dead"))
    metrics = graph.metrics | {"waves": waves}
    if gone is None:
        left, kept = slots, links
    else:
        left = tables.save(slots.join(gone, ["var", "node_id"], "left_anti"), "slots")
        kept = links.join(gone.select(F.col("var").alias("x"), F.col("node_id").alias("src")), ["x", "src"], "left_anti")
        kept = tables.save(kept.join(gone.select(F.col("var").alias("y"), F.col("node_id").alias("dst")), ["y", "dst"], "left_anti"), "links")
        spent += [slots, links]
    tables.drop(*spent)
    if direction == "both" and left.select("var").distinct().count() < len(names):
        return replace(empty_graph(graph.spark, graph.query, graph.db, slots=names, links=ends), metrics=metrics)
    return replace(
        graph, slots={v: left.where(F.col("var") == k).select("node_id") for k, v in enumerate(names)},
        links={p: kept.where(F.col("pair") == k).select("src", "dst") for k, p in enumerate(ends)}, status=status or graph.status, metrics=metrics,
    )


def contributing(graph: AnswerGraph) -> AnswerGraph:
    """The candidates and links that some instantiation uses: the graph itself if it is tight."""
    from .general import exact_by_bags

    if len(graph.links) < len(graph.slots) and not graph.query.orders:
        return prune_supports(graph, "both", status="tight")
    return exact_by_bags(graph)


def is_tight(graph: AnswerGraph) -> bool:
    """Whether every candidate and link is used by an instantiation."""
    if not isolated(graph).isEmpty():
        return False
    for (x, y), df in graph.links.items():
        loose = df.join(graph.slots[x].select(F.col("node_id").alias("src")), "src", "left_anti").limit(1).count()
        loose += df.join(graph.slots[y].select(F.col("node_id").alias("dst")), "dst", "left_anti").limit(1).count()
        if loose:
            return False
    if len(graph.links) < len(graph.slots) and not graph.query.orders:
        return True
    used = contributing(graph)
    return used.candidates().count() == graph.candidates().count() and used.link_rows().count() == graph.link_rows().count()
