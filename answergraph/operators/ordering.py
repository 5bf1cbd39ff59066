"""Left-to-right order between children of one variable, on ordered trees."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import functions as F


def bounded_links(graph):
    """Keeps a link only if it lies between the earliest end of what must come before and the latest start of what must
    come after, both found per parent candidate in the order of the constraints; then prunes what lost its support.

    One grouped minimum or maximum per constraint; any partial order among the children of a variable.
    """
    from .support import prune_supports

    q, spans = graph.query, graph.db.intervals
    parent = {y: (x, y) for x, y in graph.links}
    for a, b in q.orders:
        if parent.get(a, (None,))[0] != parent.get(b, (None, None))[0] or a not in parent:
            raise ValueError(f"{a} and {b} are not children of one variable")
    before = {v: [a for a, b in q.orders if b == v] for v in q.vars}
    after = {v: [b for a, b in q.orders if a == v] for v in q.vars}
    own = spans.select(F.col("node_id").alias("dst"), "pre", "last_pre")
    placed = {parent[v]: graph.links[parent[v]].join(own, "dst") for v in {x for o in q.orders for x in o}}

    def sweep(needs, bound, keep):
        done: set[str] = set()
        names = {x for o in q.orders for x in o}
        while len(done) < len(names):
            ready = [v for v in sorted(names - done) if set(needs[v]) <= done]
            if not ready:
                raise ValueError("the order constraints form a cycle")
            for v in ready:
                for u in needs[v]:
                    edge = placed[parent[u]].groupBy("src").agg(bound.alias("bound"))
                    placed[parent[v]] = placed[parent[v]].join(edge, "src").where(keep).drop("bound")
                done.add(v)

    sweep(before, F.min("last_pre"), F.col("pre") > F.col("bound"))
    sweep(after, F.max("pre"), F.col("last_pre") < F.col("bound"))
    links = graph.links | {p: df.select("src", "dst") for p, df in placed.items()}
    return prune_supports(replace(graph, links=links, status="loose"), "both", status="tight")
