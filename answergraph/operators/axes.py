"""Axes: for an edge constraint, the members of a slot with a partner in another one (semi-joins), and the linked pairs.

Semi-joins are on distinct ids and never materialise pairs.  Descendants use positions in sequences, preorder intervals
or ancestor lists in trees, as many joins as the kinds of nodes allow steps in layered graphs, and frontier rounds in
others; regular paths use the product with an automaton; comparisons use values and their extremes.

Slots have node_id; on sequences they carry seq_id and pos too, so that no step looks them up again.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..model import GraphDB
from ..plans.pathregex import Nfa, unary_lengths
from ..plans.query import Edge
from ..storage import Tables

#: Ranges that the values of an inequality are dealt to, so that its pairs come from equi-joins.
RANGES = 16


def _ids(df: DataFrame, name: str = "node_id") -> DataFrame:
    return df.select(F.col("node_id").alias(name))


def placed(db: GraphDB, slot: DataFrame) -> DataFrame:
    """A slot with the positions of its nodes."""
    return slot if "pos" in slot.columns else slot.select("node_id").join(db.positions, "node_id")


def edge_frame(db: GraphDB, edge: Edge) -> DataFrame:
    if edge.kind == "feature":
        return db.edges.where(F.col("feature") == edge.arg).select("src", "dst")
    return db.edges.select("src", "dst").distinct() if db.multi_label_edges else db.edges.select("src", "dst")


def _on_sequence(db: GraphDB) -> bool:
    return db.kind == "S" and db.positions is not None


def _next_to(db: GraphDB, edge: Edge) -> bool:
    """Whether the constraint is that of neighbouring positions: child, or the only feature of a sequence database."""
    return _on_sequence(db) and (edge.kind == "child" or edge.kind == "feature" and edge.arg == db.only_feature)


def _semi(slot: DataFrame, hits: DataFrame) -> DataFrame:
    return slot.join(hits, "node_id", "left_semi")


def semi(db: GraphDB, edge: Edge, slot: DataFrame, known: DataFrame, up: bool) -> DataFrame:
    """The rows of `slot` with a partner in `known`: above it if `up`, else below it."""
    if _next_to(db, edge):
        beside = placed(db, known).select("seq_id", (F.col("pos") - 1 if up else F.col("pos") + 1).alias("pos")).distinct()
        return placed(db, slot).join(beside, ["seq_id", "pos"], "left_semi").select("node_id", "seq_id", "pos")
    if edge.kind in ("child", "feature"):
        near, far = ("dst", "src") if up else ("src", "dst")
        hits = edge_frame(db, edge).join(_ids(known, near), near, "left_semi").select(F.col(far).alias("node_id"))
        return _semi(slot, hits.distinct())
    if edge.kind == "value":
        return value_semi(db, edge, slot, known, up)
    if edge.kind == "path":
        if (lengths := _lengths(db, edge)) is not None:
            return _semi(slot, length_marks(db, lengths, known, up))
        return _semi(slot, path_marks(db, edge.nfa(), known, up))
    if _on_sequence(db):
        bound = placed(db, known).groupBy("seq_id").agg((F.max("pos") if up else F.min("pos")).alias("bound"))
        return placed(db, slot).join(bound, "seq_id").where(F.col("pos") < F.col("bound") if up else F.col("pos") > F.col("bound")).drop("bound")
    if db.intervals is not None:
        return _semi(slot, interval_marks(db, known, up))
    if db.ancestors is not None:
        if up:
            return _semi(slot, _semi(db.ancestors, known).select(F.explode("anc").alias("node_id")).distinct())
        above = _semi(db.ancestors, slot).select("node_id", F.explode("anc").alias("a"))  # only the slot's own ancestors
        return _semi(slot, above.join(_ids(known, "a"), "a", "left_semi").select("node_id").distinct())
    return _semi(slot, closure_marks(db, known, up))


def pairs(db: GraphDB, edge: Edge, upper: DataFrame, lower: DataFrame) -> DataFrame:
    """(src, dst) linked by the constraint with both ends in the given sets."""
    a, b = _ids(upper, "src"), _ids(lower, "dst")
    if _next_to(db, edge):
        x = placed(db, upper).select("seq_id", (F.col("pos") + 1).alias("pos"), F.col("node_id").alias("src"))
        return x.join(placed(db, lower).select("seq_id", "pos", F.col("node_id").alias("dst")), ["seq_id", "pos"]).select("src", "dst")
    if edge.kind in ("child", "feature"):
        return edge_frame(db, edge).join(a, "src", "left_semi").join(b, "dst", "left_semi").select("src", "dst")
    if edge.kind == "value":
        return value_pairs(db, edge, upper, lower)
    if edge.kind == "path":
        if (lengths := _lengths(db, edge)) is not None:
            return length_pairs(db, lengths, upper, lower)
        return path_pairs(db, edge.nfa(), upper, lower)
    if _on_sequence(db):
        x = placed(db, upper).select("seq_id", F.col("node_id").alias("src"), F.col("pos").alias("p"))
        y = placed(db, lower).select("seq_id", F.col("node_id").alias("dst"), F.col("pos").alias("r"))
        return x.join(y, "seq_id").where("p < r").select("src", "dst")
    if db.ancestors is not None:
        up = _semi(db.ancestors, lower).select(F.explode("anc").alias("src"), F.col("node_id").alias("dst"))
        return up.join(a, "src", "left_semi").select("src", "dst")
    return closure_pairs(db, upper, lower)


# values

def _valued(db: GraphDB, slot: DataFrame, attr: str, name: str) -> DataFrame:
    return _semi(db.nodes, slot.select("node_id")).where(F.col(attr).isNotNull()).select("node_id", F.col(attr).alias(name))


def value_semi(db: GraphDB, edge: Edge, slot: DataFrame, known: DataFrame, up: bool) -> DataFrame:
    """A comparison as a semi-join: equal values meet; for the others the extremes of the known values decide."""
    op, attr = edge.arg.split(" ")
    own, other = _valued(db, slot, attr, "value"), _valued(db, known, attr, "value")
    if op == "=":
        hits = own.join(other.select("value").distinct(), "value", "left_semi")
    else:  # one row
        ends = F.broadcast(other.agg(F.min("value").alias("least"), F.max("value").alias("most")))
        if op == "!=":
            test = (F.col("value") != F.col("least")) | (F.col("value") != F.col("most"))
        elif up:
            test = F.expr(f"value {op} most")
        else:
            test = F.expr(f"least {op} value")
        hits = own.join(ends, test)
    return _semi(slot, hits.select("node_id"))


def value_pairs(db: GraphDB, edge: Edge, upper: DataFrame, lower: DataFrame) -> DataFrame:
    """Pairs of candidates whose values compare as asked.  Inequalities hold for a fixed share of all pairs; their values
    are dealt to ranges (by bounds from the data), a range meets those beside it, and only equal ranges are looked at."""
    op, attr = edge.arg.split(" ")
    x = _valued(db, upper, attr, "a").withColumnRenamed("node_id", "src")
    y = _valued(db, lower, attr, "b").withColumnRenamed("node_id", "dst")
    if op == "=":
        return x.join(y, F.col("a") == F.col("b")).select("src", "dst")
    every = F.array(*[F.lit(k) for k in range(RANGES)])
    if op == "!=":
        dealt, own = F.explode(every), F.pmod(F.hash("b"), F.lit(RANGES))
    else:
        cut = lambda c: reduce(lambda total, k: total + (F.col(c) > F.col("cuts")[k]).cast("int"), range(RANGES - 1), F.lit(0))
        probes = F.lit([k / RANGES for k in range(1, RANGES)])
        cuts = F.broadcast(x.select(F.col("a").alias("v")).unionByName(y.select(F.col("b").alias("v"))).agg(F.percentile_approx("v", probes, 200).alias("cuts")))  # one row
        x, y = x.join(cuts, F.col("cuts").isNotNull()), y.join(cuts, F.col("cuts").isNotNull())
        dealt, own = F.explode(F.sequence(cut("a"), F.lit(RANGES - 1))), cut("b")
    return x.withColumn("range", dealt).join(y.withColumn("range", own), "range").where(F.expr(f"a {op} b")).select("src", "dst")


# distances in sequences

def _lengths(db: GraphDB, edge: Edge):
    """On sequences whose edges all have one feature a regular path is a set of distances: no rounds are needed."""
    return unary_lengths(edge.nfa(), db.only_feature) if _on_sequence(db) and db.only_feature else None


def length_marks(db: GraphDB, lengths: tuple[list[int], int | None], known: DataFrame, up: bool) -> DataFrame:
    some, tail = lengths
    own, sign = placed(db, known), -1 if up else 1
    out = db.positions.select("node_id").limit(0)
    if some:
        at = own.select("seq_id", F.explode(F.array(*[F.col("pos") + sign * k for k in some])).alias("pos")).distinct()
        out = out.unionByName(db.positions.join(at, ["seq_id", "pos"], "left_semi").select("node_id"))
    if tail is not None:
        bound = own.groupBy("seq_id").agg((F.max("pos") if up else F.min("pos")).alias("bound"))
        inside = F.col("pos") <= F.col("bound") - tail if up else F.col("pos") >= F.col("bound") + tail
        out = out.unionByName(db.positions.join(bound, "seq_id").where(inside).select("node_id"))
    return out.distinct()


def length_pairs(db: GraphDB, lengths: tuple[list[int], int | None], upper: DataFrame, lower: DataFrame) -> DataFrame:
    some, tail = lengths
    x = placed(db, upper).select("seq_id", F.col("node_id").alias("src"), F.col("pos").alias("p"))
    y = placed(db, lower).select("seq_id", F.col("node_id").alias("dst"), F.col("pos").alias("r"))
    both, far = x.join(y, "seq_id"), F.col("r") - F.col("p")
    fits = F.lit(False) if tail is None else far >= tail
    return both.where(fits | far.isin(some) if some else fits).select("src", "dst")


# closures

def closure_marks(db: GraphDB, known: DataFrame, up: bool) -> DataFrame:
    """Everything above (or below) a set.  Where the kinds of nodes bound the length of paths, so many joins in one plan;
    else one frontier round per step, until nothing new appears."""
    near, far = ("dst", "src") if up else ("src", "dst")
    if db.depth is not None:
        edges, step, found = db.edges.select(near, far), _ids(known, near), []
        for _ in range(db.depth):
            step = edges.join(step, near, "left_semi").select(F.col(far).alias(near)).distinct()
            found.append(step.select(F.col(near).alias("node_id")))
        return reduce(DataFrame.unionByName, found).distinct() if found else known.select("node_id").limit(0)
    tables = Tables(db.spark, "closure")
    edges = tables.save(db.edges.select(near, far).distinct(), "edges")
    frontier, found = known.select("node_id"), None
    while True:
        step = edges.join(_ids(frontier, near), near, "left_semi").select(F.col(far).alias("node_id")).distinct()
        if found is not None:
            step = step.join(found, "node_id", "left_anti")
        frontier = tables.save(step, "frontier")
        if frontier.isEmpty():
            return found if found is not None else frontier
        found = frontier if found is None else found.unionByName(frontier)


def closure_pairs(db: GraphDB, upper: DataFrame, lower: DataFrame) -> DataFrame:
    """Pairs along one or more edges, grown from the upper set; only nodes above the lower set are walked."""
    useful = closure_marks(db, lower, True).unionByName(lower.select("node_id")).distinct()
    edges = db.edges.select("src", "dst")
    edges = (edges.distinct() if db.multi_label_edges else edges).join(_ids(useful, "dst"), "dst", "left_semi").select("src", "dst")
    first = lambda e: e.join(_ids(upper, "src"), "src", "left_semi").select(F.col("src").alias("seed"), F.col("dst").alias("node_id"))
    on = lambda e: e.withColumnRenamed("src", "node_id")
    end = lambda found: _semi(found, lower.select("node_id")).select(F.col("seed").alias("src"), F.col("node_id").alias("dst"))
    if db.depth is not None:
        step = first(edges)
        found = [step]
        for _ in range(db.depth - 1):
            step = step.join(on(edges), "node_id").select("seed", F.col("dst").alias("node_id")).distinct()
            found.append(step)
        return end(reduce(DataFrame.unionByName, found).distinct())
    tables = Tables(db.spark, "pairs")
    edges = tables.save(edges, "edges")
    frontier = tables.save(first(edges), "frontier")
    found = frontier
    while not frontier.isEmpty():
        step = frontier.join(on(edges), "node_id").select("seed", F.col("dst").alias("node_id")).distinct()
        frontier = tables.save(step.join(found, ["seed", "node_id"], "left_anti"), "frontier")
        found = found.unionByName(frontier)
    return end(found)


# regular paths

def _transitions(db: GraphDB, nfa: Nfa) -> DataFrame:
    """The automaton's steps: as many rows as the expression has symbol pairs, so they are broadcast."""
    return F.broadcast(db.spark.createDataFrame(nfa.transitions or [(0, "", 0)][:0], "a int, wanted string, b int"))


def _stepped(frontier: DataFrame, edges: DataFrame, steps: DataFrame, up: bool) -> DataFrame:
    near, far, now, then = ("dst", "src", "b", "a") if up else ("src", "dst", "a", "b")
    moved = frontier.join(edges, frontier["node_id"] == edges[near]).join(steps, F.col("state") == F.col(now))
    moved = moved.where(F.col("wanted").isNull() | (F.col("wanted") == F.col("feature")))
    keep = [c for c in frontier.columns if c not in ("node_id", "state")]
    return moved.select(*keep, F.col(far).alias("node_id"), F.col(then).alias("state")).distinct()


def _product(db: GraphDB, nfa: Nfa, start: DataFrame, up: bool) -> DataFrame:
    """All (…, node, state) reached from the start rows in the product of graph and automaton."""
    wanted = {f for _, f, _ in nfa.transitions}
    edges = db.edges.select("src", "dst", "feature")
    edges = edges if None in wanted else edges.where(F.col("feature").isin(sorted(wanted)))  # only features of the expression
    steps = _transitions(db, nfa)
    if db.depth is not None:
        step = start.distinct()
        found = [step]
        for _ in range(db.depth):
            step = _stepped(step, edges, steps, up)
            found.append(step)
        return reduce(DataFrame.unionByName, found).distinct()
    tables = Tables(db.spark, "product")
    edges = tables.save(edges, "edges")
    frontier = found = tables.save(start.distinct(), "start")
    while True:
        step = _stepped(frontier, edges, steps, up).join(found, found.columns, "left_anti")
        frontier = tables.save(step, "frontier")
        if frontier.isEmpty():
            return found
        found = found.unionByName(frontier)


def path_marks(db: GraphDB, nfa: Nfa, known: DataFrame, up: bool) -> DataFrame:
    """Ends of paths in the language that begin (or end) in `known`; without seeds, so at most states x nodes rows."""
    begin = sorted(nfa.accept) if up else [0]
    start = known.select("node_id", F.explode(F.array(*[F.lit(s) for s in begin]) if begin else F.array().cast("array<int>")).alias("state"))
    found = _product(db, nfa, start, up)
    return found.where(F.col("state") == 0 if up else F.col("state").isin(sorted(nfa.accept))).select("node_id").distinct()


def path_pairs(db: GraphDB, nfa: Nfa, upper: DataFrame, lower: DataFrame) -> DataFrame:
    live = path_marks(db, nfa, lower, True)
    start = _semi(upper.select("node_id"), live).select(F.col("node_id").alias("seed"), "node_id", F.lit(0).alias("state"))
    found = _product(db, nfa, start, False).where(F.col("state").isin(sorted(nfa.accept)))
    return _semi(found, lower.select("node_id")).select(F.col("seed").alias("src"), F.col("node_id").alias("dst")).distinct()


# ordered trees

def interval_marks(db: GraphDB, known: DataFrame, up: bool) -> DataFrame:
    """Descendant marks of ordered trees from preorder intervals: one sort within each tree and no pairs at all.

    A node has an ancestor in the set if the furthest interval begun by a marked node before it still covers it; it
    has a descendant there if marks lie between its number and the last number inside it.  Trees without a mark are left
    out before the sort.  A tree is a document or a page, so one tree fits a task.
    """
    marked = db.intervals.join(known.select("node_id", F.lit(1).alias("mark")), "node_id", "left").withColumn("mark", F.coalesce("mark", F.lit(0)))
    rows = marked.join(_semi(db.intervals, known.select("node_id")).select("tree_id").distinct(), "tree_id", "left_semi")
    line = W.partitionBy("tree_id").orderBy("pre")
    if not up:
        reach = F.max(F.when(F.col("mark") == 1, F.col("last_pre"))).over(line.rowsBetween(W.unboundedPreceding, -1))
        return rows.withColumn("reach", reach).where("reach >= pre").select("node_id")
    none = F.lit(None).cast("long")
    ends = rows.select("tree_id", F.col("pre").alias("at"), none.alias("node_id"), "mark", F.lit(0).alias("side"))
    # marks up to the last number inside, less those up to the node itself: each node asks at both ends
    asks = rows.select("tree_id", F.explode(F.array(F.struct(F.col("last_pre").alias("at"), F.lit(1).alias("sign")), F.struct(F.col("pre").alias("at"), F.lit(-1).alias("sign")))).alias("e"), "node_id")
    asks = asks.select("tree_id", "e.at", "node_id", F.lit(0).alias("mark"), F.lit(1).alias("side"), "e.sign")
    upto = F.sum("mark").over(W.partitionBy("tree_id").orderBy("at", "side").rowsBetween(W.unboundedPreceding, 0))
    counted = ends.withColumn("sign", F.lit(0)).unionByName(asks).withColumn("upto", upto)
    return counted.where("side = 1").groupBy("node_id").agg(F.sum(F.col("upto") * F.col("sign")).alias("inside")).where("inside > 0").select("node_id")
