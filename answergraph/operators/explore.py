"""Reading answer graphs: search, browsing, views, slot hiding, clusters, cascades and construction."""

from __future__ import annotations

import json
from dataclasses import replace
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..model import GraphDB
from ..plans.query import PathQuery
from ..storage import Tables
from . import axes
from .graph import AnswerGraph, Lazy
from .support import prune_supports


def neighbours(g: AnswerGraph, var: str, other: str) -> DataFrame:
    """(node_id, other_id): candidates of `var` with those of `other` they reach; over several links these are composed."""
    for (x, y), df in g.links.items():
        if {x, y} == {var, other} and x != y:
            return df.select(F.col("src" if x == var else "dst").alias("node_id"), F.col("dst" if x == var else "src").alias("other_id"))
    before, todo = {var: None}, [var]
    while todo:
        v = todo.pop(0)
        for x, y in g.links:
            if v in (x, y) and (w := y if v == x else x) not in before:
                before[w] = v
                todo.append(w)
    if other not in before:
        raise ValueError(f"no links lead from {var} to {other}")
    path = [other]
    while path[-1] != var:
        path.append(before[path[-1]])
    path.reverse()
    out = neighbours(g, path[0], path[1])
    for a, b in zip(path[1:], path[2:]):
        step = neighbours(g, a, b).select(F.col("node_id").alias("other_id"), F.col("other_id").alias("next"))
        out = out.join(step, "other_id").select("node_id", F.col("next").alias("other_id")).distinct()
    return out


def degrees(g: AnswerGraph, var: str, other: str) -> DataFrame:
    return neighbours(g, var, other).groupBy("node_id").agg(F.count("*").alias("degree"))


def top_by_degree(g: AnswerGraph, var: str, other: str, k: int = 1) -> DataFrame:
    """Candidates with the most links, ties of the k-th place included.

    The k-th largest degree is found among the distinct degrees, so no window runs over all candidates.
    """
    d = degrees(g, var, other)
    sizes = d.groupBy("degree").agg(F.count("*").alias("n")).orderBy(F.desc("degree")).limit(k)
    upto = F.sum("n").over(W.orderBy(F.desc("degree")).rowsBetween(W.unboundedPreceding, -1))  # k rows
    cut = sizes.withColumn("before", F.coalesce(upto, F.lit(0))).where(F.col("before") < k).agg(F.min("degree").alias("cut"))
    return d.join(F.broadcast(cut), F.col("degree") >= F.col("cut")).drop("cut")


def having_degree(g: AnswerGraph, var: str, other: str, op: str, k: int) -> DataFrame:
    return degrees(g, var, other).where(F.expr(f"degree {op} {int(k)}"))


def aggregate(g: AnswerGraph, var: str, other: str, *measures: str, attr: str = "num", weight: str = "candidates") -> DataFrame:
    """Several aggregates (avg, min, max, sum, count) of an attribute of the linked candidates, in one pass.

    With weight='answers' each linked candidate counts once for every answer that holds both: by sums of products where
    the two variables share a link of a tree query, else by listing the answers.  Nulls take no part in avg, min, max
    and sum; count counts linked candidates (or answers), null or not.
    """
    pairs = neighbours(g, var, other)
    values = g.db.nodes.select(F.col("node_id").alias("other_id"), F.col(attr).alias("value"))
    rows = pairs.join(values, "other_id")
    if weight == "answers":
        pair = next((p for p in ((var, other), (other, var)) if p in g.links), None)
        if pair is not None and len(g.links) < len(g.slots) and not g.query.orders:
            far = {var: "node_id", other: "other_id"}
            both = g.link_counts(*pair).select(F.col("src").alias(far[pair[0]]), F.col("dst").alias(far[pair[1]]), F.col("n_answers").alias("w"))
        else:
            both = g.answers(vars=None).groupBy(F.col(var).alias("node_id"), F.col(other).alias("other_id")).agg(F.count("*").alias("w"))
        rows = rows.join(both, ["node_id", "other_id"])
    else:
        rows = rows.withColumn("w", F.lit(1))
    weighed = F.sum(F.col("value") * F.col("w").cast("double"))
    made = {
        "avg": F.try_divide(weighed, F.sum(F.when(F.col("value").isNotNull(), F.col("w").cast("double")))), "min": F.min("value"), "max": F.max("value"),
        "sum": weighed, "count": F.sum("w"),
    }
    return rows.groupBy("node_id").agg(*[made[m].alias(m) for m in measures])


def common(g: AnswerGraph, a: int, b: int, var: str, via: str) -> DataFrame:
    near = neighbours(g, var, via)
    return near.where(F.col("node_id") == a).select("other_id").intersect(near.where(F.col("node_id") == b).select("other_id"))


def difference(g: AnswerGraph, a: int, b: int, var: str, via: str) -> DataFrame:
    near = neighbours(g, var, via)
    return near.where(F.col("node_id") == a).select("other_id").subtract(near.where(F.col("node_id") == b).select("other_id"))


def compare(g: AnswerGraph, other: AnswerGraph) -> DataFrame:
    """var, node_id, side ('both', 'left', 'right') of the candidates of two graphs."""
    a = g.candidates().withColumn("l", F.lit(True))
    b = other.candidates().withColumn("r", F.lit(True))
    side = F.when(F.col("l").isNull(), "right").when(F.col("r").isNull(), "left").otherwise("both")
    return a.join(b, ["var", "node_id"], "full").select("var", "node_id", side.alias("side"))


def scan(g: AnswerGraph, var: str, condition: Column | str | None = None, order: str | None = None) -> DataFrame:
    out = g.slots[var].join(g.db.nodes, "node_id")
    out = out if condition is None else out.where(condition)
    return out if order is None else out.orderBy(order)


def subtree(db: GraphDB, ids: DataFrame, depth: int | None = None) -> DataFrame:
    """(root, node_id) of what lies below the given nodes, `depth` steps down or all the way."""
    if depth is None:
        return axes.pairs(db, PathQuery().descendant("x", "y").edges[0], ids, db.nodes.select("node_id")).select(F.col("src").alias("root"), F.col("dst").alias("node_id"))
    out = step = ids.select(F.col("node_id").alias("root"), "node_id")
    found = None
    for _ in range(depth):
        step = step.join(db.edges.select(F.col("src").alias("node_id"), "dst"), "node_id").select("root", F.col("dst").alias("node_id")).distinct()
        found = step if found is None else found.unionByName(step)
    return found.distinct() if found is not None else out.limit(0)


def browse(g: AnswerGraph, var: str) -> DataFrame:
    """A line for each candidate: its caption and how many candidates of each neighbouring slot it links with."""
    out = g.slots[var].join(g.db.nodes.select("node_id", F.col("text").alias("caption")), "node_id", "left") if g.db else g.slots[var]
    for x, y in g.links:
        if var in (x, y):
            other = y if var == x else x
            out = out.join(degrees(g, var, other).withColumnRenamed("degree", f"n_{other}"), "node_id", "left")
    return out


def follow(g: AnswerGraph, var: str, ids: DataFrame, to: str) -> DataFrame:
    return neighbours(g, var, to).join(ids, "node_id", "left_semi").select(F.col("other_id").alias("node_id")).distinct()


def restrict(g: AnswerGraph, var: str, keep: DataFrame) -> AnswerGraph:
    """The view of the answers whose candidate for `var` is among `keep`; the rest of the graph is tightened after it.

    The result is tight if the graph is a tight one of a tree query; of others it stays complete and is marked loose.
    """
    slots = Lazy({}) | g.slots
    slots[var] = g.slots[var].join(keep.select("node_id"), "node_id", "left_semi")
    return _retightened(g, slots)


def _retightened(g: AnswerGraph, slots: dict) -> AnswerGraph:
    tree = len(g.links) < len(g.slots) and not g.query.orders
    return prune_supports(replace(g, slots=slots), "both", status=g.status if tree else "loose")


def hide(g: AnswerGraph, *names: str) -> AnswerGraph:
    """Drops variables; links through a hidden one are inherited by composition.

    A hidden variable of three or more neighbours leaves links pair by pair, which say less than the graph did, and where
    the links form a cycle a composed link need not be in an answer: the result is then marked loose.
    """
    slots, links, status = Lazy({}) | g.slots, dict(g.links.items()), g.status
    for v in names:
        slots = Lazy({w: dict.__getitem__(slots, w) for w in slots if w != v})
        near = []
        for p in [p for p in links if v in p]:
            df = links.pop(p)
            if p[0] != p[1]:
                near.append((p[1] if p[0] == v else p[0], df.select(F.col("src" if p[0] == v else "dst").alias("mid"), F.col("dst" if p[0] == v else "src").alias("end")), p[1] == v))
        if len(near) > 2 or len(near) == 2 and len(g.links) >= len(g.slots):
            status = "loose"
        for i, (a, left, a_first) in enumerate(near):
            for b, right, _ in near[i + 1:]:
                x, y = (a, b) if a_first else (b, a)
                first, second = (left, right) if a_first else (right, left)
                df = first.select("mid", F.col("end").alias("src")).join(second.select("mid", F.col("end").alias("dst")), "mid").select("src", "dst").distinct()
                links[x, y] = df if (x, y) not in links else links[x, y].join(df, ["src", "dst"], "left_semi")
    query = replace(g.query, vars=tuple(slots), labels=tuple(x for x in g.query.labels if x[0] in slots), edges=(), values=(), orders=(), hidden=frozenset())
    return replace(g, query=query, slots=slots, links=links, status=status)


def cluster(g: AnswerGraph, var: str, by: DataFrame) -> tuple[DataFrame, dict[str, DataFrame]]:
    """Merges candidates that agree on attributes: `by` has node_id and the attributes.

    Gives the clusters with their member counts, and for each neighbouring slot the merged links with multiplicity.
    """
    attrs = [c for c in by.columns if c != "node_id"]
    members = g.slots[var].join(by, "node_id")
    links = {}
    for x, y in g.links:
        if var in (x, y) and x != y:
            other = y if var == x else x
            links[other] = neighbours(g, var, other).join(by, "node_id").groupBy(*attrs, "other_id").agg(F.count("*").alias("n_links"))
    return members.groupBy(*attrs).agg(F.count("*").alias("n_members")), links


def save(g: AnswerGraph, path: str) -> None:
    """Candidates and links partitioned by variable, with the query beside them."""
    g.candidates().write.mode("overwrite").partitionBy("var").parquet(f"{path}/candidates")
    g.link_rows().write.mode("overwrite").partitionBy("src_var", "dst_var").parquet(f"{path}/links")
    meta = {"vars": list(g.slots), "links": list(g.links), "status": g.status, "labels": g.query.labels, "edges": [(e.x, e.y, e.kind, e.arg) for e in g.query.edges]}
    g.spark.createDataFrame([(json.dumps(meta),)], "meta string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")


def load(spark: SparkSession, path: str, db: GraphDB | None = None) -> AnswerGraph:
    meta = json.loads(spark.read.text(f"{path}/meta").first()[0])
    q = PathQuery(tuple(meta["vars"]))
    for var, label in meta["labels"]:
        if var in meta["vars"]:
            q = q.label(var, label)
    for x, y, kind, arg in meta["edges"]:
        if x in meta["vars"] and y in meta["vars"]:
            q = q.edge(x, y, kind, arg)
    nodes = spark.read.schema("node_id long, var string").parquet(f"{path}/candidates")
    links = spark.read.schema("src long, dst long, src_var string, dst_var string").parquet(f"{path}/links")
    return AnswerGraph(
        spark, q, {v: nodes.where(F.col("var") == v).select("node_id") for v in meta["vars"]},
        {(x, y): links.where((F.col("src_var") == x) & (F.col("dst_var") == y)).select("src", "dst") for x, y in map(tuple, meta["links"])}, meta["status"], db,
    )


def as_database(g: AnswerGraph) -> GraphDB:
    """An answer graph is a labelled graph itself: label slot:x, feature x.y, and the labels its nodes had."""
    ids = g.candidates().select("node_id").distinct()
    edges = g.link_rows().select("src", "dst", F.concat_ws("_", "src_var", "dst_var").alias("feature"), F.lit(0).alias("ord"))
    labels = g.candidates().select("node_id", F.concat(F.lit("slot:"), "var").alias("label"))
    if g.db is None:
        return GraphDB(ids.select("node_id", F.lit(None).cast("string").alias("text"), F.lit(None).cast("double").alias("num")), edges, labels, "G", multi_label_edges=True)
    own = g.db.labels.select("node_id", "label").join(ids, "node_id", "left_semi")
    return GraphDB(g.db.nodes.join(ids, "node_id", "left_semi"), edges, labels.unionByName(own), "G" if g.db.kind == "G" else "D", multi_label_edges=True)


def refine(g: AnswerGraph, labels: dict[str, list[str]] | None = None, keep: dict[str, DataFrame] | None = None) -> AnswerGraph:
    """A stricter query answered from a base graph: more labels or conditions on its slots, then tightened."""
    slots = Lazy({}) | g.slots
    for v, wanted in (labels or {}).items():
        for label in wanted:
            slots[v] = slots[v].join(g.db.labels.where(F.col("label") == label).select("node_id"), "node_id", "left_semi")
    for v, df in (keep or {}).items():
        slots[v] = slots[v].join(df.select("node_id"), "node_id", "left_semi")
    return _retightened(g, slots)


def extend(g: AnswerGraph, more: PathQuery | str, mode: str = "auto") -> AnswerGraph:
    """The base graph's query with further constraints of any kind (edges, variables, labels, comparisons): built anew, but
    from the candidates that the base graph left, not from the whole database."""
    from ..plans.query import parse_query
    from .planner import build

    more = parse_query(more) if isinstance(more, str) else more
    base = {v: g.slots[v] for v in g.slots}
    graph = build(replace(g.db, base=base), g.query.and_(more), mode)
    return replace(graph, db=g.db)


def construct(g: AnswerGraph, root: str) -> DataFrame:
    """Nested rows from the links, without listing answers: node_id and, per child variable, an array of such rows.

    For queries without undirected cycles; what a cycle ties together cannot be nested (hide or restrict first).
    """
    if len(g.links) >= len(g.slots) or root not in g.slots:
        raise ValueError("only tree queries nest, and from one of their variables")

    def rows(v: str, above: str | None) -> DataFrame:
        out = g.slots[v]
        for x, y in g.links:
            if v in (x, y) and (w := y if v == x else x) != above:
                below = rows(w, v)
                link = neighbours(g, v, w)
                nested = link.join(below.select(F.col("node_id").alias("other_id"), *[c for c in below.columns if c != "node_id"]), "other_id")
                item = F.struct(F.col("other_id").alias("node_id"), *[c for c in below.columns if c != "node_id"])
                out = out.join(nested.groupBy("node_id").agg(F.sort_array(F.collect_list(item)).alias(w)), "node_id")
        return out

    return rows(root, None)
