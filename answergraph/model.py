"""Labelled graph databases as DataFrames."""

from __future__ import annotations

from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .storage import Tables

#: The kind of a node is in the top bits of its id, its own number below.
KIND_SHIFT = 58
LOCAL = (1 << KIND_SHIFT) - 1


def bounded(number: Column, limit: int, what: str) -> Column:
    """The number, or an error where it does not fit below the limit: ids never run into one another silently."""
    number = number.cast("long")
    return F.when(number.isNull() | ((number >= 0) & (number < limit)), number).otherwise(F.raise_error(F.lit(f"{what} does not fit below {limit}")))


def packed(high: Column, low: Column, width: int, what: str) -> Column:
    return high.cast("long") * width + bounded(low, width, what)


def node_key(kind: int, number: Column) -> Column:
    return F.lit(kind << KIND_SHIFT) + bounded(number, 1 << KIND_SHIFT, "a node number")


@dataclass(frozen=True)
class GraphDB:
    """nodes(node_id, attrs), edges(src, dst, feature, ord), labels(node_id, label).

    `kind` is S, T, D or G.  Sequences also carry positions(node_id, seq_id, pos), numbered without gaps along the edges
    (and, when stored, labels carry them too); trees ancestors(node_id, anc), the ancestors from the root down, and, where
    siblings are ordered, intervals(node_id, tree_id, pre, last_pre).
    """

    nodes: DataFrame
    edges: DataFrame
    labels: DataFrame
    kind: str
    positions: DataFrame | None = None
    ancestors: DataFrame | None = None
    intervals: DataFrame | None = None
    #: The feature of all edges, where there is but one.
    only_feature: str | None = None
    #: Whether a pair of nodes may have edges of several features.
    multi_label_edges: bool = False
    #: Longest path that the kinds of nodes allow, where their graph has no cycle: so many steps close any walk.
    depth: int | None = None
    #: Candidates that a base graph left, by variable: a refined query begins with them.
    base: dict[str, DataFrame] | None = None

    @property
    def spark(self) -> SparkSession:
        return self.nodes.sparkSession

    @classmethod
    def from_frames(cls, nodes: DataFrame, edges: DataFrame, labels: DataFrame, kind: str | None = None, multi_label_edges: bool = False, **more) -> GraphDB:
        """Checks that edges and labels refer to nodes, that ids are unique and that an edge has one feature; finds the kind if not given."""
        if nodes.groupBy("node_id").count().where("count > 1").limit(1).count():
            raise ValueError("a node id occurs twice")
        ids = nodes.select("node_id")
        for what, frame in (("edge", edges.select(F.explode(F.array("src", "dst")).alias("node_id"))), ("label", labels.select("node_id"))):
            if frame.distinct().join(ids, "node_id", "left_anti").limit(1).count():
                raise ValueError(f"an {what} refers to a node that is not there")
        edges, labels = edges.dropDuplicates(["src", "dst", "feature"]), labels.distinct()
        if not multi_label_edges and edges.groupBy("src", "dst").count().where("count > 1").limit(1).count():
            raise ValueError("a pair of nodes has two edges")
        db = cls(nodes, edges, labels, kind or "G", multi_label_edges=multi_label_edges, **more)
        return db if kind else replace(db, kind=classify_database(db))

    def stored(self) -> GraphDB:
        """The same database read from written tables: adapters' unions are computed once, label and feature filters
        skip row groups (rows are sorted by them), and plans of queries stay small."""
        tables = Tables(self.spark, "database")
        labels = self.labels
        if self.kind == "S" and self.positions is not None and "pos" not in labels.columns:
            labels = labels.join(self.positions, "node_id")
        frames = {"nodes": self.nodes, "edges": self.edges.sortWithinPartitions("feature", "src"), "labels": labels.sortWithinPartitions("label")}
        frames |= {n: df for n in ("positions", "ancestors", "intervals") if (df := getattr(self, n)) is not None}
        saved = replace(self, **tables.save_all(frames))
        return replace(saved, depth=schema_depth(saved.edges))

    def with_positions(self) -> GraphDB:
        """Numbers the nodes of each sequence; rounds grow with the logarithm of the longest one."""
        tables = Tables(self.spark, "positions")
        jump = self.nodes.select("node_id").join(self.edges.select(F.col("dst").alias("node_id"), F.col("src").alias("up")), "node_id", "left")
        jump = tables.save(jump.select("node_id", F.coalesce("up", "node_id").alias("up"), F.col("up").isNotNull().cast("long").alias("pos")), "jump")
        while True:  # every node knows a node `pos` places before it; each round doubles the reach
            far = jump.select(F.col("node_id").alias("up"), F.col("up").alias("further"), F.col("pos").alias("more"))
            then = tables.save(jump.join(far, "up").select("node_id", F.col("further").alias("up"), (F.col("pos") + F.col("more")).alias("pos")), "jump")
            if then.agg(F.sum("pos")).first() == jump.agg(F.sum("pos")).first():
                return replace(self, positions=then.select("node_id", F.col("up").alias("seq_id"), "pos"))
            jump = then

    def with_ancestors(self) -> GraphDB:
        """Each tree node's ancestors, level by level."""
        tables = Tables(self.spark, "ancestors")
        up = self.edges.select(F.col("dst").alias("node_id"), F.col("src").alias("parent"))
        level = self.nodes.select("node_id").join(up, "node_id", "left_anti").select("node_id", F.array().cast("array<bigint>").alias("anc"))
        level = tables.save(level, "level")
        found = level
        while True:
            level = tables.save(up.join(level.select(F.col("node_id").alias("parent"), "anc"), "parent").select("node_id", F.concat("anc", F.array("parent")).alias("anc")), "level")
            if level.isEmpty():
                return replace(self, ancestors=found)
            found = found.unionByName(level)

    def with_intervals(self) -> GraphDB:
        """Preorder numbers of ordered trees, from the places of siblings on the way to each node.  One sort in each tree."""
        way = self.ancestors.select("node_id", F.posexplode(F.concat("anc", F.array("node_id"))).alias("depth", "a"))
        way = way.join(self.edges.select(F.col("dst").alias("a"), "ord"), "a", "left")
        paths = way.groupBy("node_id").agg(F.sort_array(F.collect_list(F.struct("depth", F.coalesce("ord", F.lit(-1)).alias("ord")))).alias("path"))
        sizes = self.ancestors.select(F.explode("anc").alias("node_id")).groupBy("node_id").agg(F.count("*").alias("below"))
        rows = self.ancestors.select("node_id", F.coalesce(F.get("anc", F.lit(0)), "node_id").alias("tree_id")).join(paths, "node_id").join(sizes, "node_id", "left")
        pre = F.row_number().over(W.partitionBy("tree_id").orderBy(F.transform("path", lambda p: p["ord"]))).cast("long") - 1
        rows = rows.select("node_id", "tree_id", pre.alias("pre"), F.coalesce("below", F.lit(0)).alias("below"))
        return replace(self, intervals=rows.select("node_id", "tree_id", "pre", (F.col("pre") + F.col("below")).alias("last_pre")))


def schema_depth(edges: DataFrame) -> int | None:
    """The longest path in the graph of node kinds (at most 16 squared pairs), None if that graph has a cycle."""
    kind = lambda c: F.shiftrightunsigned(c, KIND_SHIFT).cast("int")
    pairs = {(r.a, r.b) for r in edges.select(kind("src").alias("a"), kind("dst").alias("b")).distinct().collect()}
    depth = 0
    while pairs:
        if depth > 64:
            return None
        above = {a for a, _ in pairs}
        pairs = {(a, b) for a, b in pairs if b in above}  # a step shorter
        depth += 1
    return depth


def proven_acyclic(db: GraphDB) -> bool:
    """Whether the edges as they are have no cycle: all lead to a later kind of node, a later position or a greater depth, as
    one pass shows; where none of these does, the database is classified."""
    if schema_depth(db.edges) is not None:
        return True
    rank = None
    if db.positions is not None:
        rank = db.positions.select("node_id", F.col("seq_id").cast("string").alias("part"), F.col("pos").cast("long").alias("at"))
    elif db.ancestors is not None:
        rank = db.ancestors.select("node_id", F.lit("").alias("part"), F.size("anc").cast("long").alias("at"))
    if rank is not None:
        ends = [rank.select(F.col("node_id").alias(c), F.col("part").alias(f"{c}_part"), F.col("at").alias(f"{c}_at")).hint("merge") for c in ("src", "dst")]
        rows = db.edges.select("src", "dst").join(ends[0], "src", "left").join(ends[1], "dst", "left")
        if rows.where(~F.coalesce((F.col("src_part") == F.col("dst_part")) & (F.col("src_at") < F.col("dst_at")), F.lit(False))).isEmpty():
            return True
    return classify_database(db) != "G"


def violations(db: GraphDB) -> DataFrame:
    """check, n: repeated node ids, edges and labels without their nodes, and pairs of nodes with several edges."""
    ids = db.nodes.select("node_id")
    ends = db.edges.select(F.explode(F.array("src", "dst")).alias("node_id"))
    rows = {
        "repeated node": db.nodes.groupBy("node_id").count().where("count > 1"),
        "edge without node": ends.distinct().join(ids, "node_id", "left_anti"),
        "label without node": db.labels.select("node_id").distinct().join(ids, "node_id", "left_anti"),
        "double edge": db.edges.groupBy("src", "dst").count().where("count > 1"),
    }
    frames = [df.agg(F.count("*").alias("n")).select(F.lit(what).alias("check"), "n") for what, df in rows.items()]
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def classify_database(db: GraphDB) -> str:
    """S, T, D or G.  Where no node has two parents, cycles show by following parents twice as far each round; else
    sources are peeled, unless the kinds of nodes exclude cycles already."""
    edges = db.edges.select("src", "dst").distinct()
    tables = Tables(db.spark, "classify")
    several = not edges.groupBy("dst").count().where("count > 1").isEmpty()
    if not several:
        jump = tables.save(edges.select(F.col("dst").alias("node"), F.col("src").alias("up")), "jump")
        left = jump.count()
        while left:  # who still has an ancestor that far up; on a cycle everyone always has
            jump = tables.save(jump.join(jump.select(F.col("node").alias("up"), F.col("up").alias("further")), "up").select("node", F.col("further").alias("up")), "jump")
            now = jump.count()
            if now == left:
                return "G"
            left = now
        return "S" if edges.groupBy("src").count().where("count > 1").isEmpty() else "T"
    if schema_depth(edges) is None:
        rest = tables.save(edges, "edges")
        while True:
            peeled = tables.save(rest.join(rest.select(F.col("dst").alias("src")).distinct(), "src", "left_semi"), "edges")
            now, was = peeled.count(), rest.count()
            if not now:
                break
            if now == was:
                return "G"
            rest = peeled
    return "D"
