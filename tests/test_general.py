"""Orders, comparisons, disconnected parts, budgets and what is read off graphs, against brute force."""

import random
from dataclasses import replace

import pytest
from answergraph import hardness, storage
from answergraph.model import classify_database, violations
from answergraph.operators import axes, explore, general, measures, planner, relational, support
from answergraph.operators.planner import build, explain, has_answer
from answergraph.plans.classify import classify_problem
from answergraph.plans.query import Edge, parse_query
from answergraph.reference import LocalDB, brute_answers, brute_graph
from answergraph.sources.adapters import holders, literal_db, rows_of
from pyspark.sql import functions as F

from test_build import frames


def same(db, local, q):
    g, want = build(db, q), brute_graph(local, q)
    assert frames(g) == want, q
    return g


def test_parts_in_different_sequences(spark):
    edges, labels = [(1, 2), (2, 3), (10, 11)], [(1, "A"), (10, "B")]
    db, local = literal_db(spark, edges, labels), LocalDB(edges, labels)
    q = parse_query("A(x), B(b), x -> m, m -> p, x =+> p")
    assert db.kind == "S" and explain(db, q)["method"] == "parts"
    same(db, local, q)
    assert has_answer(db, q) and not has_answer(db, parse_query("A(x), B(b), x -> m, m -> p, x =+> p, b -> c, c -> d"))


@pytest.mark.parametrize("seed", range(4))
def test_acyclic_queries_on_sequences(spark, seed):
    """Sparse slots on longer sequences, where arc consistency alone is loose; features, neighbours and descendants."""
    rng = random.Random(100 + seed)
    n = 14
    edges = [(i, i + 1, rng.choice("ffg")) for i in range(n) if i != 8]
    labels = [(i, x) for i in range(n + 1) for x in "XYZW" if rng.random() < 0.45]
    db, local = literal_db(spark, edges, labels), LocalDB(edges, labels, range(n + 1))
    step = rng.choice(["->", "-[f]->"])
    q = parse_query(rng.choice([
        f"X(x), Y(y), Z(z), W(w), x {step} y, y -> z, x =+> w, w =+> z", f"X(x), Y(y), Z(z), x =+> y, y {step} z, x =+> z", "X(x), Y(y), W(w), x =+> y, x =+> w, y =+> z, w =+> z",
    ]))
    assert explain(db, q)["method"] == "pinned sequences"
    same(db, local, q)
    assert has_answer(db, q) == bool(brute_answers(local, q))


@pytest.mark.parametrize("seed", range(5))
def test_comparisons(spark, seed):
    rng = random.Random(seed)
    n = 9
    edges = [(rng.randrange(i), i) for i in range(1, n)]
    labels = [(i, x) for i in range(n) for x in "AB" if rng.random() < 0.7]
    values = {i: rng.randint(0, 3) for i in range(n) if rng.random() < 0.9}
    db, local = literal_db(spark, edges, labels, list(range(n)), kind="T", values=values), LocalDB(edges, labels, range(n), values)
    texts = ["A(x), x -> y, B(z), y.num = z.num", "A(x), x =+> y, x =+> z, y.num <= z.num", "A(x), B(y), x.num != y.num, x.num <= y.num", "x -> y, z =+> w, x.num < z.num", "x -> y, x -> z, y.num = z.num, y.num != x.num"]
    q = parse_query(texts[seed])
    g = same(db, local, q)
    assert g.answers().count() == len(brute_answers(local, q)) and has_answer(db, q) == bool(brute_answers(local, q))
    loose = general.build_values(db, q, "prune")
    assert all(s <= frames(loose)[0][v] for v, s in brute_graph(local, q)[0].items())
    if loose.status == "tight":
        assert frames(loose) == frames(g)


@pytest.mark.parametrize("seed", range(4))
def test_sibling_orders(spark, seed):
    rng = random.Random(seed)
    n = 12
    edges = sorted((rng.randrange((i + 1) // 2), i) for i in range(1, n))
    labels = [(i, x) for i in range(n) for x in "AB" if rng.random() < 0.8]
    db = literal_db(spark, edges, labels, list(range(n)), kind="T").with_intervals()
    local = LocalDB(edges, labels, range(n)).number(edges)
    assert {r.node_id: (r.pre, r.last_pre) for r in db.intervals.collect()} == local.spans
    texts = ["A(y), x =+> y, x =+> z, y << z", "x -> y, x =+> z, x =+> w, y << z, y << w", "A(y), x -> y, x -> z, B(w), x -> w, y << z, z << w", "x =+> y, x =+> z, x -> w, z =+> t, y << z"]
    q = parse_query(texts[seed])
    g = same(db, local, q)
    assert g.count_answers().first()[0] == g.answers().count() == len(brute_answers(local, q))
    with pytest.raises(ValueError):
        g.marginals()


def test_orders_in_cyclic_queries(spark):
    edges, labels = [(0, 1), (0, 2), (0, 3), (3, 4)], [(i, "A") for i in range(5)]
    values = {1: 1, 2: 1, 3: 2, 4: 1}
    db = literal_db(spark, edges, labels, kind="T", values=values).with_intervals()
    local = LocalDB(edges, labels, values=values).number(edges)
    for text in ("x -> y, x =+> z, y.num = z.num, y << z", "x -> y, x -> z, z -> w, x =+> w, y << z"):
        same(db, local, parse_query(text))


def test_interval_marks_equal_ancestors(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(i), i) for i in range(1, 25)]
    db = literal_db(spark, edges, [], kind="T")
    ordered, edge = replace(db.with_intervals(), ancestors=None), Edge("x", "y", "descendant")
    some = rows_of(spark, [(i,) for i in rng.sample(range(25), 6)], "node_id long")
    for up in (True, False):
        want = {r.node_id for r in axes.semi(replace(db, intervals=None), edge, db.nodes, some, up).collect()}
        assert {r.node_id for r in axes.semi(ordered, edge, db.nodes, some, up).collect()} == want


def test_budget(spark):
    edges = [(0, i) for i in range(1, 9)] + [(i, 20) for i in range(1, 9)]
    db, q = literal_db(spark, edges, [], kind="D"), parse_query("x -> y, y -> z, x -> w, w -> z")
    assert build(db, q).status == "tight"
    small = build(db, q, budget_rows=3)
    assert small.status == "loose" and small.metrics["over_budget"]
    with pytest.raises(general.BudgetExceeded):
        build(db, q, "tight", 3)


@pytest.mark.parametrize("text", ["x -> y, y -> z, x -> w, w -> z", "x -> y, x -> z, y.num != z.num, y << z", "x -> y, x -> z, y.num < z.num"])
def test_no_budget_unless_named(spark, monkeypatch, text):
    """Candidates and links are those of the answers at every size of input: no size of a join makes build() leave any out."""
    monkeypatch.setattr(planner, "BUDGET_ROWS", 3, raising=False)  # as if the input were large
    edges = [(0, i) for i in range(1, 7)] + [(i, 20 + i % 2) for i in range(1, 7)]
    values = {i: i % 3 for i in range(22)}
    tree = "num" in text
    edges = edges[:6] if tree else edges
    nodes = list(range(7)) if tree else None
    db = literal_db(spark, edges, [], nodes, kind="T" if tree else "D", values=values if tree else None)
    local = LocalDB(edges, [], nodes or (), values if tree else {})
    db, local = (db.with_intervals(), local.number(edges)) if tree else (db, local)
    assert same(db, local, parse_query(text)).status == "tight"


COMPARED = [
    "x -> y, x -> z, y.num < z.num", "x -> y, x -> z, z.num <= y.num", "x -> y, x -> z, y.num != z.num", "A(x), x -> y, x -> z, z.num != y.num, y.num <= z.num",
    "x -> y, x -> z, y.num != z.num, z.num < y.num", "x -> y, x =+> z, A(y), B(z), y << z, y.num != z.num", "x -> y, x -> z, z << y, y.num != z.num, A(w), x =+> w",
    "y -> x, x -> z, y.num < z.num, z -> w, y =+> v, B(v)", "w -> x, x =+> y, x -> z, y.num != z.num, y.num <= z.num, y -> t, A(t)", "x -> y, x -> z, y.text != z.text, y.num <= z.num",
]


@pytest.mark.parametrize("seed", range(len(COMPARED)))
def test_compared_neighbours(spark, monkeypatch, seed):
    """Two neighbours of a variable are compared without joining their links."""
    monkeypatch.setattr(general, "bags_of", None)
    monkeypatch.setattr(general, "HUB_PAIRS", 1 << 24 if seed % 3 else 2)
    rng = random.Random(seed)
    n, q = 12, parse_query(COMPARED[seed])
    kind = "T" if q.orders or seed % 2 else "D"
    edges = sorted({(rng.randrange((i + 1) // 2), i) for i in range(1, n) for _ in range(1 if kind == "T" else 3)})
    labels = [(i, x) for i in range(n) for x in "AB" if rng.random() < 0.7]
    values = {i: rng.randint(0, 2) for i in range(n) if rng.random() < 0.9}
    db = literal_db(spark, edges, labels, list(range(n)), kind=kind, values=values)
    local = LocalDB(edges, labels, range(n), values)
    if kind == "T":
        db, local = db.with_intervals(), local.number(edges)
    if "text" in COMPARED[seed]:
        db = replace(db, nodes=db.nodes.withColumn("text", F.when(F.col("num").isNotNull(), F.concat(F.lit("t"), (F.col("num") % 2).cast("int").cast("string")))))
        want = {v: set() for v in q.vars}
        for a in brute_answers(local, parse_query("x -> y, x -> z, y.num <= z.num")):
            if values[a["y"]] % 2 != values[a["z"]] % 2:
                want = {v: want[v] | {a[v]} for v in q.vars}
        assert frames(build(db, q))[0] == want
    else:
        g = same(db, local, q)
        assert g.answers().count() == len(brute_answers(local, q))


def test_aggregates_skip_nulls_and_weigh_answers(spark):
    edges = [(0, 1), (0, 2), (0, 3), (1, 4), (1, 5)]
    db = literal_db(spark, edges, [(0, "r"), (4, "l"), (5, "l")], kind="T", values={1: 4.0, 3: 7.0})
    row = explore.aggregate(build(db, parse_query("r(x), x -> y")), "x", "y", "avg", "min", "max", "sum", "count").first()
    assert (row["avg"], row["min"], row["max"], row["sum"], row["count"]) == (5.5, 4.0, 7.0, 11.0, 3)
    g = build(db, parse_query("r(x), x -> y, x -> z, z -> w"))
    weighed = explore.aggregate(g, "x", "y", "avg", "count", weight="answers").first()
    assert weighed["count"] == 6 and weighed["avg"] == 5.5
    links = {(r.src, r.dst): r.n_answers for r in g.link_counts("z", "w").collect()}
    assert links == {(1, 4): 3, (1, 5): 3}


def test_cycles_do_not_nest_and_hidden_ones_are_loose(spark):
    db = literal_db(spark, [(0, 1), (0, 2), (1, 3), (2, 3)], [(0, "a"), (1, "b"), (2, "c"), (3, "d")], kind="D")
    g = build(db, parse_query("a(x), b(y), c(z), d(w), x -> y, x -> z, y -> w, z -> w"))
    assert g.status == "tight" and support.is_tight(g)
    with pytest.raises(ValueError):
        explore.construct(g, "x")
    assert explore.hide(g, "y").status == "loose" and explore.hide(build(db, parse_query("a(x), x -> y, y -> w")), "y").status == "tight"
    assert frames(support.contributing(general.build_loose(db, g.query)))[0] == frames(g)[0]


def test_extended_queries_begin_with_the_base(spark):
    edges, labels = [(0, 1), (0, 2), (1, 3), (2, 4)], [(0, "r"), (3, "leaf")]
    db, local = literal_db(spark, edges, labels, kind="T"), LocalDB(edges, labels)
    base = build(db, parse_query("r(x), x -> y"))
    more = explore.extend(base, "y -> z, leaf(z)")
    assert frames(more) == brute_graph(local, parse_query("r(x), x -> y, y -> z, leaf(z)"))


def test_pruning_counts_supports(spark):
    """A long chain of deaths: every wave takes one more candidate."""
    n = 11
    edges = [(i, i + 1) for i in range(n)]
    db, q = literal_db(spark, edges, [(0, "a")], kind="S"), parse_query("x -> y, y -> z, z -> w")
    raw = general.raw_graph(db, q, general.Tables(spark, "t"))
    pruned = support.prune_supports(raw)
    assert frames(pruned) == brute_graph(LocalDB(edges, [(0, "a")]), q) and pruned.metrics["waves"] >= 1


def test_databases(spark):
    assert classify_database(literal_db(spark, [(i, (i + 1) % 5) for i in range(5)], [], kind="G")) == "G"
    assert classify_database(literal_db(spark, [(0, 1), (1, 2), (2, 0), (2, 3)], [], kind="G")) == "G"
    assert classify_database(literal_db(spark, [(0, 1), (0, 2), (2, 3), (3, 4)], [], kind="G")) == "T"
    assert {r.check: r.n for r in violations(literal_db(spark, [(0, 1)], [(0, "a")], kind="T")).collect()} == {"repeated node": 0, "edge without node": 0, "label without node": 0, "double edge": 0}
    for bad in ([(1, 2, "a"), (1, 2, "b")],):
        with pytest.raises(ValueError):
            literal_db(spark, bad, [])
    with pytest.raises(ValueError):
        literal_db(spark, [(1, 2)], []).from_frames(rows_of(spark, [(1, None, None)], "node_id long, text string, num double"), rows_of(spark, [(1, 2, "e", 0)], "src long, dst long, feature string, ord int"), rows_of(spark, [], "node_id long, label string"))


def test_hard_instances(spark):
    for name in ("one clause", "all triples of four"):
        clauses = hardness.INSTANCES[name]
        db, q = hardness.exactly_one(spark, clauses)
        assert has_answer(db, q) == hardness.solvable(clauses)
    assert classify_problem(q, "T").decision == "NP-complete"


def test_passages_anywhere(spark):
    docs = rows_of(spark, [(1, "the quick brown\nfox jumps over the lazy dog"), (2, "aquick brown"), (3, "xx alpha beta"), (4, None), (5, "")], "doc_id long, text string")
    passages = rows_of(spark, [(1, "uick brown\nfox ju"), (2, "quick"), (3, "ick bro"), (4, "alpha beta gamma"), (5, ""), (6, "jumps over the lazy do"), (7, None)], "item_id long, text string")
    got = {(r.doc_id, r.item_id) for r in holders(docs, passages).collect()}
    assert got == {(1, 1), (1, 2), (2, 2), (1, 3), (2, 3), (1, 6)}


def test_relational(spark):
    left = rows_of(spark, [(1, 5), (1, 2), (2, 9), (3, 1)], "k long, t long")
    right = rows_of(spark, [(1, 2, 20), (1, 4, 40), (2, 10, 100)], "k long, t long, v long")
    got = {(r.k, r.t): r.last for r in relational.as_of(left, right, ["k"], "t", "v", "last").collect()}
    assert got == {(1, 5): 40, (1, 2): 20, (2, 9): None, (3, 1): None}
    points, spans = spark.range(30).select(F.col("id").cast("double").alias("p")), rows_of(spark, [(1, 0.0, 7.5), (2, 7.0, 7.0), (3, 28.0, 99.0)], "i long, a double, b double")
    assert sorted((r.p, r.i) for r in relational.in_intervals(points, "p", spans, "a", "b", 5.0).collect()) == [*((float(k), 1) for k in range(8)), (28.0, 3), (29.0, 3)]


def test_measures(spark):
    db = literal_db(spark, [(0, 1), (0, 2), (1, 3), (2, 3)], [(0, "a")], kind="D")
    q = parse_query("a(x), x =+> y")
    assert measures.parameters(db, q) == {"q": 2, "e": 1, "n": 4, "edges": 4, "a": 3} and measures.database_weight(db) == 9
    g = build(db, q)
    assert measures.is_complete(g, g.answers()) and all(r.holds for r in measures.within_bounds(g, db, q).collect())


def test_places_are_not_broadcast(spark, monkeypatch):
    """Tables with a row a position are small as files and large in memory, so no join may take their size for granted."""
    plans, save = [], general.Tables.save
    monkeypatch.setattr(general.Tables, "save", lambda self, df, name: (plans.append((name, df._jdf.queryExecution().executedPlan().toString())), save(self, df, name))[1])
    edges = [(i, i + 1) for i in range(6)]
    db = literal_db(spark, edges, [(1, "A"), (2, "B")])
    q = parse_query("A(x), B(w), x -> m, m -> p, x =+> w, w =+> p")
    g = general.build_dag_on_sequences(db, q)
    assert frames(g) == brute_graph(LocalDB(edges, [(1, "A"), (2, "B")]), q)
    assert has_answer(db, q)
    joins = [plan for name, plan in plans if name in ("next", "bounds", "alive")]
    assert len(joins) >= 4 and not any("BroadcastHashJoin" in plan for plan in joins)


def test_comparisons_are_tests_of_bags(spark, monkeypatch):
    """Where other constraints bring two variables together, their comparison makes no pairs across all candidates."""
    def never(*_):
        raise AssertionError("pairs of a comparison")

    monkeypatch.setattr(axes, "value_pairs", never)
    edges = [(0, 1), (0, 2), (5, 3), (5, 4), (5, 6)]
    values = {1: 2, 2: 1, 3: 1, 4: 2, 6: 2}
    db = literal_db(spark, edges, [], list(range(7)), kind="T", values=values).with_intervals()
    local = LocalDB(edges, [], range(7), values).number(edges)
    same(db, local, parse_query("x -> y, x -> z, y.num < z.num"))
    same(db, local, parse_query("x -> y, x -> z, y.num != z.num, y << z"))


def test_cyclic_queries_look_at_the_edges(spark):
    """That a cyclic query has no answer follows from the edges, not from the kind that a database is said to have."""
    q = parse_query("x -> y, y -> x")
    for edges in ([(0, 1), (1, 2), (2, 1)], [(0, 1), (1, 2)]):
        db, local = literal_db(spark, edges, [], kind="D"), LocalDB(edges, [])
        same(db, local, q)
        assert has_answer(db, q) == bool(brute_answers(local, q))


def test_risen_slots_are_not_broadcast(spark, monkeypatch):
    """Slots that a sweep has written are joined by sorting where their files pass a size, however small a broadcast looks."""
    monkeypatch.setattr(storage, "SORTED_BYTES", 0, raising=False)
    edges, labels = [(i, i + 1) for i in range(6)], [(1, "A"), (2, "A"), (3, "A"), (5, "A")]
    db, q = literal_db(spark, edges, labels).stored(), parse_query("A(a), A(b), a -> b")
    g = build(db, q)
    assert frames(g) == brute_graph(LocalDB(edges, labels), q)
    plans = [df._jdf.queryExecution().executedPlan().toString() for df in (g.slots["b"], g.links["a", "b"])]
    assert all("Join" in plan and "BroadcastHashJoin" not in plan for plan in plans)


def test_bags_are_not_broadcast(spark, monkeypatch):
    """Written links and bags are joined by sorting where their files pass a size."""
    monkeypatch.setattr(storage, "SORTED_BYTES", 0, raising=False)
    plans, save = [], general.Tables.save
    monkeypatch.setattr(general.Tables, "save", lambda self, df, name: (plans.append((name, df._jdf.queryExecution().executedPlan().toString())), save(self, df, name))[1])
    edges, labels = [(1, 2), (1, 3), (2, 4), (3, 4), (1, 5)], [(1, "A"), (4, "B")]
    db, q = literal_db(spark, edges, labels), parse_query("A(n), B(l), n -> c, c -> l, n -> s, s -> l")
    assert has_answer(db, q) == bool(brute_answers(LocalDB(edges, labels), q))
    joins = [plan for name, plan in plans if name.startswith("bag-") and "Join" in plan]
    assert joins and not any("BroadcastHashJoin" in plan for plan in joins)
