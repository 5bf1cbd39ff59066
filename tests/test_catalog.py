import duckdb
import pytest
from answergraph import catalog
from answergraph.plans.classify import CLASSES, classify_problem, classify_query
from answergraph.plans.pathregex import compile_path
from answergraph.plans.query import Edge, parse_query

SF = "/root/testdata/sf0.001"
TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


@pytest.mark.parametrize("name", ["ag_motivating_candidates", "ag_motivating_links", "ag_seq_funnel_links", "ag_tree_tree_candidates", "ag_regex_seq_links", "ag_tree_ordered_links", "hide_slot", "search_top", "view_restrict", "ag_dag_on_seq_links", "ag_dag_dag_links", "ag_value_orders_links", "ag_page_tree", "stream_late", "stream_funnel", "stream_upkeep", "stream_sessions", "op_windows", "fn_document_nodes", "ag_seq_walk_grouped", "scaling_chain", "sql_surface"])
def test_equals_sql(spark, name):
    con = duckdb.connect()
    for t in TABLES:
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{SF}/{t}.parquet'")
    got, want = catalog.queries()[name](spark, SF).toPandas(), con.execute(catalog.oracles()[name]).df()
    assert sorted(got.columns) == sorted(want.columns)
    assert shown(got) == shown(want)


def shown(df):
    return sorted(tuple("NULL" if v is None or v != v else str(v) for v in row) for row in df[sorted(df.columns)].astype(object).values.tolist())


def test_paths():
    for text, yes, no in (("a.(b|c)*.d", ["ad", "abcbd"], ["a", "abc"]), ("a+", ["a", "aaa"], ["", "b"]), ("_?.b", ["b", "xb"], ["x", ""]), ("()|a", ["", "a"], ["aa"]), ("(a?.b?)*", ["", "ba", "ab"], ["c"])):
        nfa = compile_path(text)
        assert all(nfa.matches(list(w)) for w in yes) and not any(nfa.matches(list(w)) for w in no), text
    for bad in ("(a", "a)", "*", "a &"):
        with pytest.raises(ValueError):
            compile_path(bad)
    assert Edge("x", "y", "path", "_._*").simplified().kind == "descendant" and Edge("x", "y", "path", "(f)").simplified() == Edge("x", "y", "feature", "f")
    for text in ("(a)|(b)", "a b", "((a)|(b)).c", "()", "(a.b)"):
        assert Edge("x", "y", "path", text).simplified().nfa().transitions == compile_path(text).transitions, text
    assert Edge("x", "y", "path", " ((f)) ").simplified().arg == "f" and Edge("x", "y", "path", "a b").simplified().kind == "path"


def test_classes():
    assert classify_query(parse_query("x -> y, y =+> z")).letter == "S"
    assert classify_query(parse_query("x -> y, x -> z")).junctions == ("x",)
    poly = classify_query(parse_query("x -> y, z -> y"))
    assert poly.letter == "D" and poly.forest
    assert classify_query(parse_query("x -> y, y -> x")).letter == "G"
    assert classify_problem(parse_query("x -> y"), "T").bound == "q*n*a"
    assert classify_problem(parse_query("x -[a*]-> y"), "G").bound == "q^2*n*a"
    assert classify_problem(parse_query("x -> y, y -> z, x -> z"), "S").bound == "q*e*n^3*a"
    assert classify_problem(parse_query("x -> y, y -> z, x -> z"), "T").decision == "NP-complete"
    assert classify_problem(parse_query("x -> y, x -> z, y.v = z.v"), "T").decision == "NP-complete"
    assert len(CLASSES) == 13
    with pytest.raises(ValueError):
        parse_query("x => y")


@pytest.mark.parametrize("name", ["ag_problem_class", "ag_query_shape", "ag_spanning_choice", "browse_example", "cluster_example"])
def test_reads_a_given_table(spark, tmp_path, name):
    """Without the tables there is no result: none is made up."""
    with pytest.raises(Exception, match="PATH_NOT_FOUND|does not exist|FileNotFound"):
        catalog.queries()[name](spark, f"{tmp_path}/nothing").collect()
