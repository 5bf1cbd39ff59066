"""Registered studies: models and classes, loose graphs, measures, hard instances, blow-ups, scaling, documents and links."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import hardness
from . import workloads as wl
from .catalog import ANS, FUNNEL, db, graph, local
from .model import LOCAL, classify_database, node_key, violations
from .operators import axes, baselines, explore, general, grouped, measures, reduce, support
from .operators.graph import AnswerGraph
from .operators.planner import build, explain, has_answer
from .plans.classify import choose_spanning, classify_problem, classify_query, merge_parallel
from .plans.query import Edge, PathQuery, parse_query
from .registry import entry, values
from .sources import adapters as A

# ---- models, queries and classes

DANGLING = " + ".join(f"(SELECT count(*) FROM {t} WHERE {c} NOT IN (SELECT {k} FROM {o}))" for t, c, k, o in (("nation", "n_regionkey", "r_regionkey", "region"), ("customer", "c_nationkey", "n_nationkey", "nation"), ("orders", "o_custkey", "c_custkey", "customer"), ("lineitem", "l_orderkey", "o_orderkey", "orders")))


@entry("model_violations", f"SELECT 'repeated node' AS \"check\", CAST(0 AS BIGINT) AS n UNION ALL SELECT 'edge without node', CAST({DANGLING} AS BIGINT) UNION ALL SELECT 'label without node', CAST(0 AS BIGINT) UNION ALL SELECT 'double edge', CAST(0 AS BIGINT)")
def _(s, d):
    return violations(db(s, d, A.geo_order_tree))


KINDS = {"event_sequences": "S", "geo_order_tree": "T", "supply_dag": "D", "trade_dag": "D", "transition_graph": "G", "conversation_sequences": "S"}


@entry("model_kinds", values("adapter, kind", list(KINDS.items())))
def _(s, d):
    return s.createDataFrame([(n, classify_database(db(s, d, getattr(A, n)))) for n in KINDS], "adapter string, kind string")


# Fixed cases: query, kind of database; class, whether simple, bound of building, decision.
CLASS_CASES = [
    ("x -> y, y =+> z", "S", "S-S", True, "q*n*a", "polynomial"), ("x -> y", "T", "S-T", True, "q*n*a", "polynomial"), ("x =+> y", "D", "S-D", True, "q*n*a", "polynomial"),
    ("x -[a*]-> y", "G", "S-G", False, "q^2*n*a", "polynomial"), ("x -> y, x -> z", "S", "T-S", True, "q*n*a", "polynomial"), ("x -> y, x -[a.b]-> z", "T", "T-T", False, "q^2*n*a", "polynomial"),
    ("x -> y, x -> z", "D", "T-D", True, "q*n*a", "polynomial"), ("x -> y, x =+> z", "G", "T-G", True, "q*n*a", "polynomial"), ("x -> y, y -> z, x -> z", "S", "D-S", True, "q*e*n^3*a", "polynomial"),
    ("x -> y, y -> z, x -> z", "T", "D-T", True, "exponential", "NP-complete"), ("x -> y, y -> z, x -> z", "D", "D-D", True, "exponential", "NP-complete"), ("x -> y, y -> z, x -> z", "G", "D-G", True, "exponential", "NP-complete"),
    ("x -> y, y -> x", "G", "G-G", True, "exponential", "NP-complete"), ("x -> y, y -> x", "T", "G-T", True, "1", "no answers"), ("x -> y, x -> z, y.v = z.v", "T", "T-T", True, "exponential", "NP-complete"),
    ("x -> y, x -> z, y << z", "T", "T-T", True, "q*n*a*log(n)", "polynomial"), ("x -> y, z -> y", "D", "D-D", True, "q*n*a", "polynomial"),
]


#: A database of each kind.
KIND_OF = {"S": "event_sequences", "T": "geo_order_tree", "D": "supply_dag", "G": "transition_graph"}


@entry("ag_problem_class", values("query, database, class, simple, bound, decision", CLASS_CASES))
def _(s, d):
    """The kinds are found from the edges of the given tables' databases."""
    kinds = {letter: classify_database(db(s, d, getattr(A, KIND_OF[letter]))) for letter in KIND_OF}
    found = [(text, kinds[kind], classify_problem(parse_query(text) if "<<" not in text else ordered(text), kinds[kind])) for text, kind, *_ in CLASS_CASES]
    return s.createDataFrame([(t, k, c.name, c.simple, c.bound, c.decision) for t, k, c in found], "query string, database string, class string, simple boolean, bound string, decision string")


def ordered(text: str):
    return parse_query(text)


# The first FIRST events of each user as a query: a variable for each type, an edge where one follows another within PAUSE hours.
FIRST, PAUSE = 5, 6
SHAPES = f"""WITH RECURSIVE e AS (SELECT user_id, event_type AS t, ts, lag(event_type) OVER w AS b, lag(ts) OVER w AS bts, row_number() OVER w AS pos
        FROM events WHERE event_type IS NOT NULL WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
    h AS (SELECT * FROM e WHERE pos <= {FIRST}), v AS (SELECT DISTINCT user_id, t FROM h), a AS (SELECT DISTINCT user_id, b AS x, t AS y FROM h WHERE ts <= bts + INTERVAL {PAUSE} HOUR),
    r AS (SELECT user_id, x, y FROM a UNION SELECT r.user_id, r.x, a.y FROM r JOIN a ON a.user_id = r.user_id AND a.x = r.y),
    un AS (SELECT user_id, x, y FROM a UNION SELECT user_id, y, x FROM a),
    cc AS (SELECT user_id, t AS x, t AS y FROM v UNION SELECT cc.user_id, cc.x, un.y FROM cc JOIN un ON un.user_id = cc.user_id AND un.x = cc.y),
    vs AS (SELECT v.user_id, t, (SELECT count(*) FROM a WHERE a.user_id = v.user_id AND a.y = t) AS above, (SELECT count(*) FROM a WHERE a.user_id = v.user_id AND a.x = t) AS below,
        (SELECT min(y) FROM cc WHERE cc.user_id = v.user_id AND cc.x = t) AS part FROM v),
    q AS (SELECT user_id, count(*) AS n, count(DISTINCT part) AS parts, max(above) AS up, max(below) AS down, coalesce(string_agg(t, ',' ORDER BY t) FILTER (above = 0), '') AS roots,
        coalesce(string_agg(t, ',' ORDER BY t) FILTER (below > 1), '') AS junctions FROM vs GROUP BY user_id),
    k AS (SELECT user_id, count(*) AS edges, count(DISTINCT least(x, y) || '-' || greatest(x, y)) AS pairs, bool_or(x = y) AS loops FROM a GROUP BY user_id),
    g AS (SELECT DISTINCT user_id FROM r WHERE x = y)
    SELECT CAST(q.user_id AS BIGINT) AS user_id, CASE WHEN g.user_id IS NOT NULL THEN 'G' WHEN up > 1 THEN 'D' WHEN down > 1 THEN 'T' ELSE 'S' END AS letter,
        NOT coalesce(loops, false) AND coalesce(edges = pairs, true) AND coalesce(pairs, 0) = n - parts AS forest, CAST(parts AS BIGINT) AS parts, roots, junctions, CAST(2 * n + coalesce(edges, 0) AS BIGINT) AS weight
    FROM q LEFT JOIN k ON k.user_id = q.user_id LEFT JOIN g ON g.user_id = q.user_id"""


def shape_row(types, steps):
    q = PathQuery(tuple(sorted(types)), labels=tuple((t, t) for t in sorted(types)), edges=tuple(Edge(x, y, "child") for x, y in steps))
    sh = classify_query(q)
    return sh.letter, sh.forest, len(sh.components), ",".join(sh.roots), ",".join(sh.junctions), q.weight()


@entry("ag_query_shape", SHAPES)
def _(s, d):
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    rows = A.read(s, d, "events").where("event_type IS NOT NULL")
    rows = rows.withColumns({"pos": F.row_number().over(w), "before": F.lag("event_type").over(w), "near": F.expr(f"ts <= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL {PAUSE} HOUR")}).where(F.col("pos") <= FIRST)
    step = F.when(F.col("near"), F.struct(F.col("before").alias("x"), F.col("event_type").alias("y")))
    users = rows.groupBy("user_id").agg(F.collect_set("event_type").alias("types"), F.sort_array(F.collect_set(step)).alias("steps"))
    shape = F.udf(shape_row, "letter string, forest boolean, parts long, roots string, junctions string, weight long")
    return users.select(F.col("user_id").cast("long").alias("user_id"), shape("types", "steps").alias("shape")).select("user_id", "shape.*")


METHODS = {"ag_seq_funnel": "sweeps", "ag_tree_tree": "sweeps", "ag_polytree": "sweeps", "ag_dag_on_seq": "pinned sequences", "ag_dag_on_seq_parts": "parts", "ag_dag_dag": "exact within budget", "ag_graph_graph": "exact within budget", "ag_cyclic_on_acyclic": "empty", "ag_value_root": "exact within budget", "ag_value_parts": "sweeps", "ag_disconnected": "parts"}


@entry("ag_explain", values("workload, method", list(METHODS.items())))
def _(s, d):
    return s.createDataFrame([(n, explain(db(s, d, wl.BY_NAME[n].database), wl.BY_NAME[n].query)["method"]) for n in METHODS], "workload string, method string")


SOLVED = ("ag_seq_funnel", "ag_tree_tree", "ag_dag_on_seq", "ag_dag_dag", "ag_graph_triangle", "ag_cyclic_on_acyclic", "ag_empty_slot", "ag_value_root", "ag_disconnected")


@entry("ag_has_answer", " UNION ALL ".join(f"SELECT '{n}' AS workload, EXISTS (SELECT 1 FROM (WITH RECURSIVE {wl.BY_NAME[n].answers} SELECT * FROM ans)) AS solvable" for n in SOLVED))
def _(s, d):
    return s.createDataFrame([(n, has_answer(db(s, d, wl.BY_NAME[n].database), wl.BY_NAME[n].query)) for n in SOLVED], "workload string, solvable boolean")


@entry("axis_path_forms", f"WITH {wl.SP}, ln AS (SELECT s_suppkey AS s, s_nationkey AS n FROM supplier) SELECT 'child' AS form, CAST(s AS BIGINT) AS src, CAST(p AS BIGINT) AS dst FROM sp UNION ALL SELECT 'child', s, n FROM ln UNION ALL SELECT 'feature', s, n FROM ln UNION ALL SELECT 'descendant', s, p FROM sp UNION ALL SELECT 'descendant', s, n FROM ln UNION ALL SELECT 'descendant', s, p FROM sp")
def _(s, d):
    """Child, feature and descendant constraints written as regular paths and run by their automata."""
    base, out = db(s, d), []
    suppliers = base.labels.where("label = 'type:supplier'").select("node_id")
    for form, edge in (("child", Edge("x", "y", "child")), ("feature", Edge("x", "y", "feature", "located")), ("descendant", Edge("x", "y", "descendant"))):
        out.append(axes.path_pairs(base, edge.nfa(), suppliers, base.nodes.select("node_id")).select(F.lit(form).alias("form"), local("src"), local("dst")))
    return A.union(*out)


# ---- loose graphs

def consistency_sql(ctes: str, slots: dict[str, str], links: dict[tuple[str, str], str], rounds: int) -> str:
    """CTEs of arc consistency, unrolled: s_<v> and l_<x>_<y> after so many rounds (more than these data need)."""
    out = [ctes] + [f"s0_{v} AS MATERIALIZED ({sql})" for v, sql in slots.items()] + [f"l0_{x}_{y} AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({sql}) WHERE src IN (SELECT n FROM s0_{x}) AND dst IN (SELECT n FROM s0_{y}))" for (x, y), sql in links.items()]
    for k in range(1, rounds + 1):
        for v in slots:
            tests = [f"n IN (SELECT {'src' if v == x else 'dst'} FROM l{k - 1}_{x}_{y})" for x, y in links if v in (x, y)]
            out.append(f"s{k}_{v} AS MATERIALIZED (SELECT n FROM s{k - 1}_{v} WHERE {' AND '.join(tests)})")
        for x, y in links:
            out.append(f"l{k}_{x}_{y} AS MATERIALIZED (SELECT src, dst FROM l{k - 1}_{x}_{y} WHERE src IN (SELECT n FROM s{k}_{x}) AND dst IN (SELECT n FROM s{k}_{y}))")
    return "WITH RECURSIVE " + ", ".join(out)


ROUNDS = 8
D18, D17, D19 = wl.BY_NAME["ag_dag_graph"], wl.BY_NAME["ag_dag_dag"], wl.BY_NAME["ag_graph_graph"]
SPAN18, SPAN17, SPAN19 = [("x", "c"), ("c", "y"), ("e", "y")], [("n", "c"), ("c", "o"), ("o", "l"), ("s", "l")], [("x", "y")]
TREE18 = f"""{wl.TG}, tree AS (SELECT p.a AS x, p.b AS c, r.b AS y, u.a AS e FROM tr p JOIN tr r ON r.a = p.b JOIN tr u ON u.b = r.b JOIN nd a ON a.node = p.a AND a.t = 'view'
    JOIN nd b ON b.node = p.b AND b.t = 'click' JOIN nd c ON c.node = r.b AND c.t = 'purchase' JOIN nd f ON f.node = u.a AND f.t = 'error')"""
SLOTS18 = {v: f"SELECT DISTINCT {v} AS n FROM tree" for v in "xcey"}
LINKS18 = {(x, y): f"SELECT {x} AS src, {y} AS dst FROM tree" for x, y in SPAN18} | {("x", "e"): "SELECT a AS src, b AS dst FROM tr"}
TREE17 = f"{wl.LN}, tree AS (SELECT c_nationkey AS n, c_custkey AS c, o_orderkey AS o, l_suppkey AS s, line AS l FROM ln JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey)"
SLOTS17 = {v: f"SELECT DISTINCT {v} AS n FROM tree" for v in "ncosl"}
LINKS17 = {(x, y): f"SELECT {x} AS src, {y} AS dst FROM tree" for x, y in SPAN17} | {("n", "s"): "SELECT s_nationkey AS src, s_suppkey AS dst FROM supplier"}
TREE19 = f"{wl.TG}, tree AS (SELECT p.a AS x, p.b AS y FROM tr p JOIN nd v ON v.node = p.a AND v.t = 'view' JOIN nd w ON w.node = p.b AND w.t = 'click')"
SLOTS19 = {v: f"SELECT DISTINCT {v} AS n FROM tree" for v in "xy"}
LINKS19 = {("x", "y"): "SELECT x AS src, y AS dst FROM tree", ("y", "x"): "SELECT a AS src, b AS dst FROM tr"}


def candidates_of(slots: dict, k: int) -> str:
    return " UNION ALL ".join(f"SELECT '{v}' AS var, CAST(n AS BIGINT) AS node_id FROM s{k}_{v}" for v in slots)


def looseness_sql(w, ctes: str, slots: dict, links: dict) -> str:
    rows = [f"SELECT 'slot {v}' AS part, (SELECT count(*) FROM s{ROUNDS}_{v}) AS a, (SELECT count(DISTINCT {v}) FROM ans) AS b" for v in slots]
    rows += [f"SELECT 'link {x} {y}', (SELECT count(*) FROM l{ROUNDS}_{x}_{y}), (SELECT count(*) FROM (SELECT DISTINCT {x}, {y} FROM ans))" for x, y in links]
    own = w.answers[w.answers.rindex("ans AS ("):]
    return consistency_sql(ctes, slots, links, ROUNDS) + ", " + own + f" SELECT part, CAST(a AS BIGINT) AS n_loose, CAST(b AS BIGINT) AS n_tight, CAST(a - b AS BIGINT) AS surplus FROM ({' UNION ALL '.join(rows)})"


def looseness(s, d, w, spanning) -> DataFrame:
    base = db(s, d, w.database)
    return measures.looseness(general.build_loose(base, w.query, spanning), general.build_exact(base, w.query))


@entry("ag_loose_unpruned", consistency_sql(TREE18, SLOTS18, LINKS18, 0) + " " + candidates_of(SLOTS18, 0))
def _(s, d):
    return baselines.spanning_only(db(s, d, D18.database), D18.query, SPAN18).candidates(local=True)


@entry("ag_loose_pruned", consistency_sql(TREE18, SLOTS18, LINKS18, ROUNDS) + " " + candidates_of(SLOTS18, ROUNDS))
def _(s, d):
    return general.build_loose(db(s, d, D18.database), D18.query, SPAN18).candidates(local=True)


@entry("ag_looseness", looseness_sql(D18, TREE18, SLOTS18, LINKS18))
def _(s, d):
    return looseness(s, d, D18, SPAN18)


@entry("ag_looseness_dag", looseness_sql(D17, TREE17, SLOTS17, LINKS17))
def _(s, d):
    return looseness(s, d, D17, SPAN17)


@entry("ag_looseness_graph", looseness_sql(D19, TREE19, SLOTS19, LINKS19))
def _(s, d):
    return looseness(s, d, D19, SPAN19)


SIZES17 = "WITH c AS (SELECT " + ", ".join(f"(SELECT count(*) FROM {t}) AS {v}" for v, t in (("n", "nation"), ("c", "customer"), ("o", "orders"), ("s", "supplier"), ("l", "lineitem"))) + "), p AS (" + " UNION ALL ".join(f"SELECT '{e.x}' AS x, '{e.y}' AS y, least({e.x}, {e.y}) AS cost FROM c" for e in D17.query.edges) + ")"


@entry("ag_spanning_choice", SIZES17 + " SELECT x, y FROM (SELECT *, row_number() OVER (ORDER BY cost DESC, x DESC, y DESC) AS r FROM p) WHERE r > 1")
def _(s, d):
    """Cheapest pairs first, by the sizes of the given tables: the query is one cycle, of which the costliest pair is omitted."""
    return s.createDataFrame(choose_spanning(D17.query, general.pair_sizes(db(s, d, D17.database), D17.query)), "x string, y string")


AC_TRIANGLE = wl.BY_NAME["ag_graph_triangle"]
TYPED = {"x": "view", "y": "click", "z": "error"}


@entry("base_arc_consistency", consistency_sql(wl.TG, {v: f"SELECT node AS n FROM nd WHERE t = '{t}'" for v, t in TYPED.items()}, {p: "SELECT a AS src, b AS dst FROM tr" for p in (("x", "y"), ("y", "z"), ("z", "x"))}, ROUNDS) + " " + candidates_of(TYPED, ROUNDS))
def _(s, d):
    return baselines.arc_consistency(db(s, d, AC_TRIANGLE.database), AC_TRIANGLE.query).candidates(local=True)


@entry("ag_tree_support_prune", wl.BY_NAME["ag_tree_graph"].candidates_sql())
def _(s, d):
    w = wl.BY_NAME["ag_tree_graph"]
    return baselines.arc_consistency(db(s, d, w.database), w.query).candidates(local=True)


@entry("ag_isolated", f"WITH {wl.TG} SELECT 'x' AS var, CAST(node AS BIGINT) AS node_id FROM nd WHERE t = 'view' AND NOT (EXISTS (SELECT 1 FROM tr JOIN nd k ON k.node = b AND k.t = 'error' WHERE a = nd.node) AND EXISTS (SELECT 1 FROM tr JOIN nd k ON k.node = b AND k.t = 'click' WHERE a = nd.node))")
def _(s, d):
    """Candidates of the unpruned graph that lack a link to a child variable."""
    w = wl.BY_NAME["ag_tree_graph"]
    base, q = db(s, d, w.database), w.query
    slots = {v: reduce.seed_slot(base, q, v) for v in q.vars}
    links = {p: reduce.pairs_all(base, e, slots[p[0]], slots[p[1]]) for p, e in merge_parallel(q).items()}
    return support.isolated(AnswerGraph(s, q, slots, links, "loose", base), "down").select("var", local("node_id"))


@entry("ag_contributing", D18.candidates_sql())
def _(s, d):
    return support.contributing(general.build_loose(db(s, d, D18.database), D18.query, SPAN18)).candidates(local=True)


@entry("ag_exact_by_join", D18.links_sql())
def _(s, d):
    return general.build_exact(db(s, d, D18.database), D18.query, "join").link_rows(local=True)


@entry("ag_exact_by_conditioning", D18.links_sql())
def _(s, d):
    return general.build_exact(db(s, d, D18.database), D18.query, "condition").link_rows(local=True)


@entry("ag_over_budget", "SELECT true AS over_budget, 'loose' AS status")
def _(s, d):
    g = build(db(s, d, D17.database), D17.query, budget_rows=10)
    return s.createDataFrame([(bool(g.metrics.get("over_budget")), g.status)], "over_budget boolean, status string")


@entry("ag_ordered_count", f"WITH {wl.BY_NAME['ag_tree_ordered'].answers} SELECT CAST(count(*) AS BIGINT) AS n_answers FROM ans")
def _(s, d):
    return graph(s, d, "ag_tree_ordered").count_answers().select(F.col("n_answers").cast("long"))


# ---- measures

@entry("ag_size_bound", f"{FUNNEL}, n AS (SELECT count(*) AS n, (SELECT max(c) - 1 FROM (SELECT count(*) AS c FROM events GROUP BY user_id)) AS a FROM events), k AS (SELECT 'candidates' AS part, (SELECT count(DISTINCT x) + count(DISTINCT y) + count(DISTINCT z) FROM ans) AS n, 3 * n AS bound FROM n UNION ALL SELECT 'links', (SELECT count(*) FROM (SELECT DISTINCT x, y FROM ans)) + (SELECT count(*) FROM (SELECT DISTINCT y, z FROM ans)), 2 * n * a FROM n) SELECT part, CAST(n AS BIGINT) AS n, CAST(bound AS BIGINT) AS bound, n <= bound AS holds FROM k")
def _(s, d):
    w = wl.BY_NAME["ag_seq_funnel"]
    return measures.within_bounds(w.graph(s, d), db(s, d, w.database), w.query)


@entry("measure_weights", f"WITH {wl.SP} SELECT 'query' AS part, CAST(11 AS BIGINT) AS weight UNION ALL SELECT 'database', CAST((SELECT 3 * count(*) FROM supplier) + (SELECT 3 * count(*) FROM nation) + (SELECT 6 * count(*) + sum(len(list_distinct(string_split(p_name, ' ')))) FROM part) + (SELECT count(*) FROM sp) AS BIGINT)")
def _(s, d):
    w = wl.BY_NAME["ag_motivating"]
    return measures.weights(db(s, d), w.query)


@entry("measure_parameters", f"WITH {wl.SP}, e AS (SELECT count(*) AS n, max(c) - 1 AS a FROM (SELECT count(*) AS c FROM events GROUP BY user_id)), u AS (SELECT greatest((SELECT max(c) + 1 FROM (SELECT count(*) AS c FROM sp GROUP BY p)), (SELECT max(c) FROM (SELECT count(*) AS c FROM supplier GROUP BY s_nationkey))) AS a) SELECT 'events' AS database, CAST(3 AS BIGINT) AS q, CAST(2 AS BIGINT) AS e, (SELECT count(*) FROM events) AS n, (SELECT count(*) FROM events) - (SELECT count(DISTINCT user_id) FROM events) AS edges, CAST(e.a AS BIGINT) AS a FROM e UNION ALL SELECT 'supplies', 4, 3, (SELECT count(*) FROM supplier) + (SELECT count(*) FROM nation) + 2 * (SELECT count(*) FROM part), (SELECT count(*) FROM sp) + (SELECT count(*) FROM supplier) + (SELECT count(*) FROM part), CAST(u.a AS BIGINT) FROM u")
def _(s, d):
    rows = []
    for name, w in (("events", wl.BY_NAME["ag_seq_funnel"]), ("supplies", wl.BY_NAME["ag_motivating"])):
        p = measures.parameters(db(s, d, w.database), w.query)
        rows.append((name, p["q"], p["e"], p["n"], p["edges"], p["a"]))
    return s.createDataFrame(rows, "database string, q long, e long, n long, edges long, a long")


EV_RISE = "cl AS (SELECT * FROM ev b WHERE event_type = 'click' AND EXISTS (SELECT 1 FROM ev c WHERE c.user_id = b.user_id AND c.pos > b.pos AND c.event_type = 'purchase'))"


@entry("measure_work", f"WITH {wl.BY_NAME['ag_seq_funnel'].answers}, {EV_RISE}, t AS (" + " UNION ALL ".join(f"SELECT '{v}' AS var, (SELECT count(*) FROM ev WHERE event_type = '{e}') AS labelled, {r} AS risen, (SELECT count(DISTINCT {v}) FROM ans) AS settled" for v, e, r in (("x", "view", "(SELECT count(*) FROM ev a WHERE event_type = 'view' AND EXISTS (SELECT 1 FROM cl WHERE cl.user_id = a.user_id AND cl.pos > a.pos))"), ("y", "click", "(SELECT count(*) FROM cl)"), ("z", "purchase", "(SELECT count(*) FROM ev WHERE event_type = 'purchase')"))) + ") SELECT var, CAST(labelled AS BIGINT) AS labelled, CAST(risen AS BIGINT) AS risen, CAST(settled AS BIGINT) AS settled, CAST(labelled - settled AS BIGINT) AS dead FROM t")
def _(s, d):
    w = wl.BY_NAME["ag_seq_funnel"]
    return measures.work(db(s, d, w.database), w.query)


@entry("measure_visits", "SELECT true AS bounded, true AS memo_saves")
def _(s, d):
    """Visits of the walk: at most variables times nodes with the memo, and more without."""
    w = wl.BY_NAME["ag_seq_funnel"]
    base = db(s, d, w.database)
    rows = [grouped.walk_sequences(base, w.query, memo).groupBy("node_id").agg(F.max("visits").alias("v")).join(base.positions, "node_id").groupBy("seq_id").agg(F.max("v").alias("v")) for memo in (True, False)]
    sizes = base.positions.groupBy("seq_id").agg(F.count("*").alias("n"))
    both = rows[0].join(rows[1].withColumnRenamed("v", "plain"), "seq_id").join(sizes, "seq_id")
    return both.agg(F.bool_and(F.col("v") <= 3 * F.col("n")).alias("bounded"), F.bool_and(F.col("v") <= F.col("plain")).alias("memo_saves"))


@entry("measure_times", values("workload, class, bound, built, answered", [("ag_seq_tree", "S-T", "q*n*a", True, True), ("ag_tree_graph", "T-G", "q*n*a", True, True), ("ag_dag_graph", "D-G", "exponential", True, True)]))
def _(s, d):
    """The predicted class beside measured times; the seconds themselves are printed by bench.py."""
    rows = []
    for n in ("ag_seq_tree", "ag_tree_graph", "ag_dag_graph"):
        t = measures.timed(db(s, d, wl.BY_NAME[n].database), wl.BY_NAME[n].query, build)
        rows.append((n, t["class"], t["bound"], t["build_s"] > 0, t["first_answers_s"] > 0))
    return s.createDataFrame(rows, "workload string, class string, bound string, built boolean, answered boolean")


@entry("measure_complete", values("workload, complete, tight", [(n, True, True) for n in ("ag_seq_tree", "ag_tree_graph", "ag_dag_graph", "ag_graph_triangle")] + [("ag_dag_graph loose", True, False)]))
def _(s, d):
    rows = []
    for n in ("ag_seq_tree", "ag_tree_graph", "ag_dag_graph", "ag_graph_triangle"):
        w = wl.BY_NAME[n]
        g = w.graph(s, d).materialise()
        rows.append((n, measures.is_complete(g, baselines.flat(db(s, d, w.database), w.query)), support.is_tight(g)))
    loose = baselines.spanning_only(db(s, d, D18.database), D18.query, SPAN18).materialise()
    rows.append(("ag_dag_graph loose", measures.is_complete(loose, baselines.flat(db(s, d, D18.database), D18.query)), support.is_tight(loose)))
    return s.createDataFrame(rows, "workload string, complete boolean, tight boolean")


# ---- blow-ups, examples, scaling, hardness

BLOW = "project(x), article(y), manager(z), title(t), word:XML(t), x -> y, x -> z, y =+> t"
SIZES = ((1, 2, 1), (50, 2, 1), (7, 40, 1), (9, 2, 6), (30, 25, 4))


@entry("ag_blow_up", "SELECT CAST(k AS BIGINT) AS titles, CAST(n AS BIGINT) AS projects, CAST(m AS BIGINT) AS managers, CAST(n * k * m AS BIGINT) AS answers, CAST(2 * (n + n * m + k) + 1 AS BIGINT) AS size FROM (VALUES " + ", ".join(map(str, SIZES)) + ") AS t(k, n, m)")
def _(s, d):
    """Two projects and a shared article, and its multiples: answers grow by products, graphs by sums."""
    out = []
    for k, n, m in SIZES:
        g = build(A.blow_up(s, k, n, m).stored(), parse_query(BLOW)).materialise()
        size = g.candidates().select(F.lit(1).alias("one")).unionByName(g.link_rows().select(F.lit(1).alias("one"))).agg(F.count("*").alias("size"))
        head = [F.lit(v).cast("long").alias(c) for v, c in ((k, "titles"), (n, "projects"), (m, "managers"))]
        out.append(g.count_answers().crossJoin(size).select(*head, F.col("n_answers").cast("long").alias("answers"), "size"))
    return A.union(*out)


@entry("search_ge10", ANS + "SELECT CAST(x AS BIGINT) AS node_id, CAST(count(DISTINCT y) AS BIGINT) AS degree FROM ans GROUP BY x HAVING count(DISTINCT y) >= 10")
def _(s, d):
    return explore.having_degree(graph(s, d), "x", "y", ">=", 10).select(local("node_id"), "degree")


# An example of the answer browser: projects with their numbers of articles and a manager each.
ARTICLES = {1: 2, 2: 2, 3: 2, 4: 3, 5: 4, 6: 2}


def projects(s):
    edges = [(p, 100 * p + k) for p, n in ARTICLES.items() for k in range(n)] + [(p, 1000 * p) for p in ARTICLES]
    labels = [(p, "project") for p in ARTICLES] + [(100 * p + k, "article") for p, n in ARTICLES.items() for k in range(n)] + [(1000 * p, "manager") for p in ARTICLES]
    return build(A.literal_db(s, edges, labels, kind="T"), parse_query("project(x), article(y), manager(z), x -> y, x -> z"))


@entry("browse_example", "SELECT CAST(o_orderkey AS BIGINT) AS node_id, CAST(count(*) AS BIGINT) AS n_y, CAST(count(DISTINCT c_custkey) AS BIGINT) AS n_z FROM orders JOIN customer ON c_custkey = o_custkey JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def _(s, d):
    """Orders with their numbers of lines and a customer each."""
    g = build(db(s, d, A.geo_order_tree), parse_query("type:order(x), type:line(y), type:customer(z), z -> x, x -> y"))
    return explore.browse(g, "x").select(local("node_id"), "n_y", "n_z")


@entry("view_example", values("node_id", [(4,), (5,)]))
def _(s, d):
    g = projects(s)
    return explore.restrict(g, "x", explore.having_degree(g, "x", "y", ">=", 3)).slots["x"]


@entry("cluster_example", "SELECT c_mktsegment AS segment, CAST(count(*) AS BIGINT) AS n_members FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders) GROUP BY c_mktsegment")
def _(s, d):
    """Customers with orders, by segment."""
    g = build(db(s, d, A.geo_order_tree), parse_query("type:customer(x), type:order(y), x -> y"))
    return explore.cluster(g, "x", A.read(s, d, "customer").select(node_key(A.CUSTOMER, F.col("c_custkey")).alias("node_id"), F.col("c_mktsegment").alias("segment")))[0]


def heads(s, d, n: int = 10):
    """The first events of each user alone."""
    base = db(s, d, A.event_sequences)
    some = base.positions.where(F.col("pos") <= n)
    keep = lambda df, c: df.join(some.select(F.col("node_id").alias(c)), c, "left_semi")
    return replace(base, nodes=keep(base.nodes, "node_id"), edges=keep(keep(base.edges, "src"), "dst"), labels=keep(base.labels, "node_id"), positions=some)


STEPS = (2, 4, 6, 8)


@entry("scaling_chain", "WITH u AS (SELECT least(count(*), 10) AS n FROM events GROUP BY user_id), c AS (SELECT unnest([2, 4, 6, 8]) AS q), r AS (SELECT q, n, n - q + 1 AS m FROM c, u WHERE n >= q) SELECT CAST(q AS BIGINT) AS q, CAST(sum(factorial(n::INTEGER) / factorial(q::INTEGER) / factorial((n - q)::INTEGER)) AS BIGINT) AS answers, CAST(sum(q * m) AS BIGINT) AS candidates, CAST(sum((q - 1) * m * (m + 1) / 2) AS BIGINT) AS links FROM r GROUP BY q")
def _(s, d):
    """Chains of q descendants on the first ten events of each user: answers grow as binomials, graphs polynomially."""
    base, out = heads(s, d), []
    for k in STEPS:
        names = "abcdefgh"[:k]
        g = reduce.build_tree(base, parse_query(", ".join(f"{x} =+> {y}" for x, y in zip(names, names[1:]))))
        counts = [g.candidates().agg(F.count("*").alias("candidates")), g.link_rows().agg(F.count("*").alias("links"))]
        out.append(g.count_answers().crossJoin(counts[0]).crossJoin(counts[1]).select(F.lit(k).cast("long").alias("q"), F.col("n_answers").cast("long").alias("answers"), "candidates", "links"))
    return A.union(*out)


def hard_sql(name: str) -> str:
    clauses = hardness.INSTANCES[name]
    names = sorted({v for c in clauses for v in c})
    bits = ", ".join(f"(i >> {k}) & 1 AS {v}" for k, v in enumerate(names))
    test = " AND ".join(f"{' + '.join(c)} = 1" for c in clauses)
    return f"SELECT '{name}' AS instance, EXISTS (SELECT 1 FROM (SELECT {bits} FROM range({2 ** len(names)}) t(i)) WHERE {test}) AS solvable"


@entry("ag_hard_values", " UNION ALL ".join(hard_sql(n) for n in hardness.INSTANCES))
def _(s, d):
    return s.createDataFrame([(n, has_answer(*hardness.exactly_one(s, c))) for n, c in hardness.INSTANCES.items()], "instance string, solvable boolean")


@entry("ag_seq_walk_grouped", wl.BY_NAME["ag_seq_funnel"].candidates_sql())
def _(s, d):
    w = wl.BY_NAME["ag_seq_funnel"]
    return grouped.walk_sequences(db(s, d, w.database), w.query).select("var", local("node_id"))


# ---- structured documents, links, neighbours, drawings

ARTICLE = "split_part(split_part(html, '<article>', 2), '</article>', 1)"
NAV = "split_part(split_part(html, '<nav>', 2), '</nav>', 1)"


@entry("ag_page_tree", f"SELECT CAST(page_id AS BIGINT) AS page_id, CAST(len(regexp_extract_all({ARTICLE}, '<p>')) AS BIGINT) AS n_p, CAST(len(regexp_extract_all({NAV}, '<a ')) AS BIGINT) AS n_a FROM pages WHERE contains({ARTICLE}, '<p>') AND contains({NAV}, '<a ')")
def _(s, d):
    """Pages as ordered trees: paragraphs below the article and links below the navigation of one page."""
    g = build(db(s, d, A.page_trees), parse_query("tag:html(h), tag:article(x), tag:p(y), tag:nav(n), tag:a(a), h =+> x, x =+> y, h =+> n, n =+> a"))
    page = F.shiftrightunsigned(F.col("node_id").bitwiseAND(F.lit(LOCAL)), 24).alias("page_id")
    paragraphs, anchors = (g.slots[v].groupBy(page).agg(F.count("*").alias(c)) for v, c in (("y", "n_p"), ("a", "n_a")))
    return paragraphs.join(anchors, "page_id")


@entry("ag_page_links", "WITH l AS (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, '<a href=\"([^\"]*)\"', 1)) AS href FROM pages) SELECT href, CAST(count(*) AS BIGINT) AS n_pages FROM l GROUP BY href HAVING count(*) >= 2")
def _(s, d):
    """Pages that share link targets."""
    base = db(s, d, A.page_link_dag)
    g = build(base, parse_query("type:page(x), type:target(t), x -[links]-> t"))
    shared = explore.having_degree(g, "t", "x", ">=", 2)
    return shared.join(base.nodes, "node_id").select(F.col("text").alias("href"), F.col("degree").alias("n_pages"))


@entry("ag_neighbour_mutual", "WITH p AS (SELECT a.vec_id AS a, b.vec_id AS b, row_number() OVER (PARTITION BY a.vec_id ORDER BY list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]) DESC, b.vec_id) AS r FROM embeddings a JOIN embeddings b ON a.label = b.label AND a.vec_id <> b.vec_id), k AS (SELECT a, b FROM p WHERE r <= 3) SELECT CAST(k.a AS BIGINT) AS src, CAST(k.b AS BIGINT) AS dst FROM k JOIN k o ON o.a = k.b AND o.b = k.a")
def _(s, d):
    """Vectors that are among each other's three nearest of their label."""
    g = build(db(s, d, A.neighbour_graph), parse_query("x -[near]-> y, y -[near]-> x"))
    return g.links["x", "y"].select(local("src"), local("dst"))


@entry("render_dot", "SELECT line FROM (SELECT '  \"x:' || r_regionkey || '\" -> \"y:' || n_nationkey || '\";' AS line FROM nation JOIN region ON r_regionkey = n_regionkey)")
def _(s, d):
    g = build(db(s, d, A.geo_order_tree), parse_query("type:region(x), type:nation(y), x -> y"))
    small = replace(g, slots={v: df.select(local("node_id")) for v, df in g.slots.items()}, links={p: df.select(local("src"), local("dst")) for p, df in g.links.items()})
    return s.createDataFrame([(x,) for x in small.to_dot().split("\n") if "->" in x], "line string")
