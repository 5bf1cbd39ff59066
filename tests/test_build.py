import random

import pytest
from answergraph.operators import baselines
from answergraph.operators.general import build_dag_on_sequences, build_exact, build_loose, build_values, pinned_reduction
from answergraph.operators.planner import build, explain
from answergraph.operators.reduce import build_tree
from answergraph.operators.support import is_tight, prune_supports
from answergraph.plans.query import PathQuery, parse_query
from answergraph.reference import LocalDB, brute_answers, brute_graph, walk_sequence
from answergraph.sources.adapters import literal_db


def frames(g):
    slots = {v: {r.node_id for r in df.collect()} for v, df in g.slots.items()}
    return slots, {p: {(r.src, r.dst) for r in df.collect()} for p, df in g.links.items()}


SHARED = ([(1, 10), (2, 10), (1, 20), (2, 21), (10, 30)], [(1, "p"), (2, "p"), (10, "a"), (20, "m"), (21, "m"), (30, "t"), (30, "w")])
MOTIVE = "p(x), a(y), m(z), t(t), w(t), x -> y, x -> z, y =+> t"


def test_shared_article(spark):
    db, q = literal_db(spark, *SHARED), parse_query(MOTIVE)
    assert db.kind == "D"
    g = build(db, q)
    assert {v: len(s) for v, s in frames(g)[0].items()} == {"x": 2, "y": 1, "z": 2, "t": 1}
    assert {p: len(s) for p, s in frames(g)[1].items()} == {("x", "y"): 2, ("x", "z"): 2, ("y", "t"): 1}
    assert g.count_answers().first()[0] == 2 == g.answers().count()
    assert is_tight(g)


@pytest.mark.parametrize("k, n, m, want", [(3, 2, 1, 6), (2, 4, 1, 8), (3, 2, 2, 12)])
def test_blow_up(spark, k, n, m, want):
    edges = [(1000, 2000 + t) for t in range(k)] + [(p, 1000) for p in range(n)] + [(p, 3000 + 10 * p + j) for p in range(n) for j in range(m)]
    labels = [(p, "p") for p in range(n)] + [(1000, "a")] + [(2000 + t, x) for t in range(k) for x in ("t", "w")] + [(3000 + 10 * p + j, "m") for p in range(n) for j in range(m)]
    g = build(literal_db(spark, edges, labels), parse_query(MOTIVE))
    assert g.count_answers().first()[0] == want
    assert sum(map(len, frames(g)[0].values())) == n + 1 + n * m + k  # the graph grows by sums, not products


def test_chain(spark):
    db = literal_db(spark, [(i, i + 1) for i in range(1, 8)], [])
    assert db.kind == "S"
    g = build(db, parse_query("a =+> b, b =+> c, c =+> d"))
    slots, links = frames(g)
    assert [len(s) for s in slots.values()] == [5] * 4 and [len(s) for s in links.values()] == [15] * 3
    assert g.count_answers().first()[0] == 70 == g.answers().count()
    assert sum(r.n_answers for r in g.marginals().where("var = 'c'").collect()) == 70


def test_values(spark):
    db = literal_db(spark, [(0, i) for i in range(1, 6)], [(0, "root")], values={1: 1, 2: 1, 3: 2, 4: 2, 5: 3})
    q = parse_query("root(x), x -> y, x -> z, y.num = z.num")
    free = build_values(db, q, "coarsen")
    assert [len(s) for s in frames(free)[0].values()] == [1, 5, 5] and free.query.values
    assert build(db, q.without(values=True)).count_answers().first()[0] == 25
    exact = build_values(db, q, "exact")
    assert exact.answers().count() == 9 and exact.status == "tight"
    assert baselines.flat(db, q).count() == 9


def test_arc_consistency_is_loose_on_sequences(spark):
    marks = {"X": (0, 5, 10), "Y": (1, 6, 11), "Z": (2, 7, 12), "W": (1, 11)}
    db = literal_db(spark, [(i, i + 1) for i in range(12)], [(n, k) for k, ns in marks.items() for n in ns])
    q = parse_query("X(x), Y(y), Z(z), W(w), x -> y, y -> z, x =+> w, w =+> z")
    assert frames(baselines.arc_consistency(db, q))[0]["x"] == {0, 5, 10}
    want = ({"x": {0, 10}, "y": {1, 11}, "z": {2, 12}, "w": {1, 11}})
    assert frames(build_dag_on_sequences(db, q))[0] == want
    assert frames(build_exact(db, q))[0] == want
    assert explain(db, q)["method"] == "pinned sequences"


def test_both_directions_are_pruned(spark):
    db = literal_db(spark, [(0, 1), (0, 2), (1, 3), (2, 4), (2, 5)], [(0, "r"), (1, "j"), (2, "j"), (3, "c"), (4, "c"), (5, "d")])
    q = parse_query("r(r), j(j), c(c), d(d), r -> j, j -> c, j -> d")
    raw = baselines.arc_consistency(db, q)
    assert frames(raw)[0]["c"] == {4}
    from answergraph.operators.graph import AnswerGraph
    from answergraph.operators.reduce import pairs_all, seed_slot
    from answergraph.plans.classify import merge_parallel

    slots = {v: seed_slot(db, q, v) for v in q.vars}
    links = {p: pairs_all(db, e, slots[p[0]], slots[p[1]]) for p, e in merge_parallel(q).items()}
    assert frames(prune_supports(AnswerGraph(spark, q, slots, links, "loose", db), "down"))[0]["c"] == {3, 4}
    for strategy in ("reduce", "paths"):
        assert frames(build_tree(db, q, strategy=strategy))[0]["c"] == {4}


def test_cycles(spark):
    graph = literal_db(spark, [(1, 2), (2, 1)], [])
    q = parse_query("x -> y, y -> x")
    assert graph.kind == "G" and build(graph, q).answers().count() == 2
    tree = literal_db(spark, [(1, 2)], [])
    assert explain(tree, q)["method"] == "empty" and build(tree, q).answers().count() == 0
    loop = literal_db(spark, [(1, 1), (1, 2)], [])
    assert frames(build(loop, parse_query("x =+> y")))[1]["x", "y"] == {(1, 1), (1, 2)}


def test_edge_cases(spark):
    db = literal_db(spark, [(1, 2)], [(1, "a")])
    assert frames(build(db, parse_query("nothing(x), x -> y")))[0] == {"x": set(), "y": set()}
    assert frames(build(db, PathQuery().var("x")))[0] == {"x": {1, 2}}
    assert frames(build(db, parse_query("a(x), nothing(y), x -> z")))[0] == {"x": set(), "y": set(), "z": set()}
    assert frames(build(db, parse_query("a(x), x -[(e)*]-> y")))[0]["y"] == {1, 2}
    hidden = build(db, parse_query("x -> y, exists y"))
    assert set(hidden.slots) == {"x"} and frames(hidden)[0]["x"] == {1}


def random_case(rng, kind):
    n = rng.randint(5, 8)
    if kind == "S":
        cut = rng.randint(2, n - 1)
        edges = [(i, i + 1) for i in range(n - 1) if i != cut]
    elif kind == "T":
        edges = [(rng.randrange(i), i) for i in range(1, n)]
    else:
        pairs = [(a, b) for a in range(n) for b in range(n) if (a < b or kind == "G")]
        edges = rng.sample(pairs, min(len(pairs), 2 * n))
    edges = [(a, b, rng.choice("fg")) for a, b in edges]
    labels = [(i, x) for i in range(n) for x in "AB" if rng.random() < 0.6]
    return n, edges, labels


def random_query(rng, letter):
    q, names = PathQuery(), "xyzw"[: rng.randint(2, 4)]
    for i, v in enumerate(names):
        q = q.var(v)
        if rng.random() < 0.5:
            q = q.label(v, rng.choice("AB"))
    kinds = [("child", None), ("feature", "f"), ("descendant", None), ("path", "f*.g"), ("path", "(f|g)*")]
    pairs = [(names[i - 1] if letter == "S" else names[rng.randrange(i)], names[i]) for i in range(1, len(names))]
    if letter in "DG" and len(names) > 2:
        pairs.append((names[0], names[-1]) if letter == "D" else (names[-1], names[0]))
    for x, y in dict.fromkeys(pairs):
        kind, arg = rng.choice(kinds[:3] if letter == "D" else kinds)
        q = q.edge(x, y, kind, arg)
    return q


@pytest.mark.parametrize("seed", range(14))
def test_random_cases(spark, seed):
    rng = random.Random(seed)
    kind, letter = "STDG"[seed % 4], "STDTSDGT"[seed % 8]
    if letter == "G" and kind != "G":
        letter = "T"
    n, edges, labels = random_case(rng, kind)
    db, local = literal_db(spark, edges, labels, list(range(n))), LocalDB(edges, labels, range(n))
    q = random_query(rng, letter)
    want = brute_graph(local, q)
    if letter == "S":
        slots, links, visits = walk_sequence(local, q)
        assert (slots, links) == want and visits <= len(q.vars) * n
        assert walk_sequence(local, q, memo=False)[:2] == want
    got = frames(build(db, q))
    assert got == want, (q, db.kind)
    g = build(db, q)
    if letter in "ST":
        assert frames(build_tree(db, q, strategy="paths")) == want
        assert g.count_answers().first()[0] == len(brute_answers(local, q))
    else:
        loose = frames(build_loose(db, q))
        assert all(want[0][v] <= loose[0][v] for v in want[0])
        assert frames(build_exact(db, q, "join")) == want
        if len(q.vars) > 2 and all(want[0].values()):
            assert frames(pinned_reduction(build_loose(db, q), [q.vars[0]])) == want
