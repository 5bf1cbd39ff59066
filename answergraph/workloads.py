"""The workloads on the given tables: a database, a query, and the answers by plain SQL, from which oracles are derived."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession

from .model import GraphDB
from .operators.graph import AnswerGraph
from .operators.planner import build
from .plans.query import PathQuery, parse_query
from .sources import adapters as A
from .storage import file_system


_STORED: dict = {}


def fingerprint(spark: SparkSession, folder: str) -> tuple:
    """Names, sizes and times of what lies in a folder: other inputs, other databases."""
    fs, path = file_system(spark, folder)
    return tuple(sorted((s.getPath().getName(), s.getLen(), s.getModificationTime()) for s in fs.listStatus(path)))


def database(adapter: Callable[[SparkSession, str], GraphDB], spark: SparkSession, sf_dir: str) -> GraphDB:
    """A database is written once for a session and a folder as it is, and then queried many times."""
    key = (spark.sparkContext.applicationId, adapter.__name__, sf_dir)
    found = fingerprint(spark, sf_dir)
    if key not in _STORED or _STORED[key][0] != found:
        _STORED[key] = (found, adapter(spark, sf_dir).stored())
    return _STORED[key][1]


def forget() -> None:
    """Databases stored so far are built anew when they are next asked for."""
    _STORED.clear()


@dataclass(frozen=True)
class Workload:
    name: str
    database: Callable[[SparkSession, str], GraphDB]
    text: str
    answers: str  # DuckDB: a column per variable, holding natural numbers of nodes
    extra: Callable[[PathQuery], PathQuery] = field(default=lambda q: q)

    @property
    def query(self) -> PathQuery:
        return self.extra(parse_query(self.text))

    def graph(self, spark: SparkSession, sf_dir: str, **options) -> AnswerGraph:
        return build(database(self.database, spark, sf_dir), self.query, **options)

    def shown(self) -> list[str]:
        return [v for v in self.query.vars if v not in self.query.hidden]

    def candidates(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return self.graph(spark, sf_dir).candidates(local=True)

    def links(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return self.graph(spark, sf_dir).link_rows(local=True)

    def linked(self) -> bool:
        """Whether links are registered: there are edges between shown variables."""
        return any(not {e.x, e.y} & self.query.hidden for e in self.query.with_value_edges().edges)

    def candidates_sql(self) -> str:
        parts = [f"SELECT DISTINCT '{v}' AS var, CAST({v} AS BIGINT) AS node_id FROM ans" for v in self.shown()]
        return f"WITH RECURSIVE {self.answers} " + " UNION ALL ".join(parts)

    def links_sql(self) -> str:
        pairs = dict.fromkeys((e.x, e.y) for e in self.query.with_value_edges().edges if not {e.x, e.y} & self.query.hidden)
        parts = [f"SELECT DISTINCT '{x}' AS src_var, '{y}' AS dst_var, CAST({x} AS BIGINT) AS src, CAST({y} AS BIGINT) AS dst FROM ans" for x, y in pairs]
        return f"WITH RECURSIVE {self.answers} " + " UNION ALL ".join(parts)


EV = "ev AS (SELECT user_id, event_id, event_type, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos FROM events)"
LN = (
    "ln AS (SELECT *, l_orderkey * 16384 + l_linenumber * 1024 + row_number() OVER (PARTITION BY l_orderkey, l_linenumber "
    "ORDER BY l_partkey, l_suppkey, l_quantity, l_extendedprice, l_shipdate) - 1 AS line FROM lineitem)"
)
SP = "sp AS (SELECT DISTINCT l_suppkey AS s, l_partkey AS p FROM lineitem)"
CODE = "CASE event_type WHEN 'view' THEN 1 WHEN 'click' THEN 2 WHEN 'purchase' THEN 3 WHEN 'error' THEN 4 WHEN 'signup' THEN 5 ELSE 6 END"
TG = (
    f"st AS (SELECT user_id, event_type AS t, user_id * 8 + {CODE} AS node, lag(user_id * 8 + {CODE}) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS before FROM events), "
    "nd AS (SELECT DISTINCT node, t FROM st), tr AS (SELECT DISTINCT before AS a, node AS b FROM st WHERE before IS NOT NULL)"
)
RING = "list_contains(string_split(p_name, ' '), 'ring')"
DOC = r"dl AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS line_no FROM documents WHERE lang = 'en'), dw AS (SELECT doc_id, line_no, line, doc_id * 1048576 + line_no AS number, regexp_split_to_array(lower(line), '[^\p{L}\p{N}]+') AS words FROM dl)"

MOTIVE = "type:supplier(x), type:part(y), type:nation(z), word:ring(t), x -[supplies]-> y, x -[located]-> z, y =+> t"
MOTIVE_SQL = f"{SP}, ans AS (SELECT s AS x, p AS y, s_nationkey AS z, p_partkey AS t FROM sp JOIN supplier ON s_suppkey = s JOIN part ON p_partkey = p WHERE {RING})"
TREE_SQL = (
    f"{LN}, ans AS (SELECT c_custkey AS x, o.o_orderkey AS y, line AS l, w.o_orderkey AS w FROM customer JOIN orders o ON o.o_custkey = c_custkey "
    "JOIN ln ON l_orderkey = o.o_orderkey JOIN orders w ON w.o_custkey = c_custkey WHERE o.o_orderpriority LIKE '1%' AND l_returnflag = 'R' AND w.o_orderstatus = 'F')"
)

WORKLOADS = [
    Workload("ag_motivating", A.supply_dag, MOTIVE, MOTIVE_SQL),
    Workload("ag_seq_funnel", A.event_sequences, "view(x), click(y), purchase(z), x =+> y, y =+> z", f"""{EV},
        ans AS (SELECT a.event_id AS x, b.event_id AS y, c.event_id AS z FROM ev a JOIN ev b ON a.user_id = b.user_id AND a.pos < b.pos
        JOIN ev c ON b.user_id = c.user_id AND b.pos < c.pos WHERE a.event_type = 'view' AND b.event_type = 'click' AND c.event_type = 'purchase')"""),
    Workload("ag_seq_tree", A.geo_order_tree, "type:region(x), status=F(y), flag=R(z), x =+> y, y -> z", f"""{LN},
        ans AS (SELECT n_regionkey AS x, o_orderkey AS y, line AS z FROM ln JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey
        JOIN nation ON n_nationkey = c_nationkey WHERE o_orderstatus = 'F' AND l_returnflag = 'R')"""),
    Workload("ag_seq_dag", A.trade_dag, "type:nation(x), flag=R(y), type:part(z), x =+> y, y -> z", f"""{LN},
        ans AS (SELECT c_nationkey AS x, line AS y, l_partkey AS z FROM ln JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey WHERE l_returnflag = 'R'
        UNION SELECT s_nationkey, line, l_partkey FROM ln JOIN supplier ON s_suppkey = l_suppkey WHERE l_returnflag = 'R')"""),
    Workload("ag_seq_graph", A.transition_graph, "view(x), purchase(y), x =+> y", f"""{TG},
        cl AS (SELECT a, b FROM tr JOIN nd ON node = a AND t = 'view' UNION SELECT cl.a, tr.b FROM cl JOIN tr ON tr.a = cl.b),
        ans AS (SELECT a AS x, b AS y FROM cl JOIN nd ON node = b AND t = 'purchase')"""),
    Workload("ag_tree_seq", A.event_sequences, "view(x), click(y), error(z), x =+> y, x =+> z", f"""{EV},
        ans AS (SELECT a.event_id AS x, b.event_id AS y, c.event_id AS z FROM ev a JOIN ev b ON a.user_id = b.user_id AND a.pos < b.pos
        JOIN ev c ON a.user_id = c.user_id AND a.pos < c.pos WHERE a.event_type = 'view' AND b.event_type = 'click' AND c.event_type = 'error')"""),
    Workload("ag_tree_tree", A.geo_order_tree, "type:customer(x), priority=1(y), flag=R(l), status=F(w), x -> y, y -> l, x -> w", TREE_SQL),
    Workload("ag_tree_graph", A.transition_graph, "view(x), error(y), click(z), x -> y, x -> z", f"""{TG},
        ans AS (SELECT e.a AS x, e.b AS y, c.b AS z FROM tr e JOIN tr c ON c.a = e.a JOIN nd v ON v.node = e.a AND v.t = 'view'
        JOIN nd w ON w.node = e.b AND w.t = 'error' JOIN nd k ON k.node = c.b AND k.t = 'click')"""),
    Workload("ag_tree_dag", A.supply_dag, MOTIVE.replace("y =+> t", "y -[name]-> t"), MOTIVE_SQL),
    Workload("ag_dag_on_seq", A.event_sequences, "view(x), error(w), x -> m, m -> p, x =+> w, w =+> p", f"""{EV},
        ans AS (SELECT a.event_id AS x, b.event_id AS m, c.event_id AS p, b.event_id AS w FROM ev a JOIN ev b ON a.user_id = b.user_id AND b.pos = a.pos + 1
        JOIN ev c ON a.user_id = c.user_id AND c.pos = a.pos + 2 WHERE a.event_type = 'view' AND b.event_type = 'error')"""),
    Workload("ag_dag_tree", A.geo_order_tree, "type:nation(n), type:customer(c), type:order(o), n =+> c, c =+> o, n =+> o", """
        ans AS (SELECT c_nationkey AS n, c_custkey AS c, o_orderkey AS o FROM orders JOIN customer ON c_custkey = o_custkey)"""),
    Workload("ag_dag_dag", A.trade_dag, "type:nation(n), type:customer(c), type:order(o), type:supplier(s), type:line(l), n -> c, c -> o, o -> l, n -> s, s -> l", f"""{LN},
        ans AS (SELECT c_nationkey AS n, c_custkey AS c, o_orderkey AS o, s_suppkey AS s, line AS l FROM ln JOIN orders ON o_orderkey = l_orderkey
        JOIN customer ON c_custkey = o_custkey JOIN supplier ON s_suppkey = l_suppkey WHERE c_nationkey = s_nationkey)"""),
    Workload("ag_dag_graph", A.transition_graph, "view(x), click(c), error(e), purchase(y), x -> c, c -> y, x -> e, e -> y", f"""{TG},
        ans AS (SELECT p.a AS x, p.b AS c, q.b AS e, r.b AS y FROM tr p JOIN tr q ON q.a = p.a JOIN tr r ON r.a = p.b JOIN tr u ON u.a = q.b AND u.b = r.b
        JOIN nd a ON a.node = p.a AND a.t = 'view' JOIN nd b ON b.node = p.b AND b.t = 'click' JOIN nd d ON d.node = q.b AND d.t = 'error' JOIN nd f ON f.node = r.b AND f.t = 'purchase')"""),
    Workload("ag_graph_graph", A.transition_graph, "view(x), click(y), x -> y, y -> x", f"""{TG},
        ans AS (SELECT p.a AS x, p.b AS y FROM tr p JOIN tr q ON q.a = p.b AND q.b = p.a JOIN nd a ON a.node = p.a AND a.t = 'view' JOIN nd b ON b.node = p.b AND b.t = 'click')"""),
    Workload("ag_graph_triangle", A.transition_graph, "view(x), click(y), error(z), x -> y, y -> z, z -> x", f"""{TG},
        ans AS (SELECT p.a AS x, p.b AS y, q.b AS z FROM tr p JOIN tr q ON q.a = p.b JOIN tr r ON r.a = q.b AND r.b = p.a
        JOIN nd a ON a.node = p.a AND a.t = 'view' JOIN nd b ON b.node = p.b AND b.t = 'click' JOIN nd c ON c.node = q.b AND c.t = 'error')"""),
    Workload("ag_cyclic_on_acyclic", A.geo_order_tree, "x -> y, y -> x", "ans AS (SELECT 0 AS x, 0 AS y WHERE false)"),
    Workload("ag_regex_tree", A.geo_order_tree, "type:region(x), status=P(y), x -[has_nation.has_customer.placed]-> y", """
        ans AS (SELECT n_regionkey AS x, o_orderkey AS y FROM orders JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey WHERE o_orderstatus = 'P')"""),
    Workload("ag_regex_dag", A.supply_dag, "type:supplier(x), word:ring(y), x -[(supplies|name)*]-> y", f"""{SP},
        ans AS (SELECT s AS x, p AS y FROM sp JOIN part ON p_partkey = p WHERE {RING})"""),
    Workload("ag_regex_seq", A.event_sequences, "signup(x), error(y), x -[next.next.(next)*]-> y", f"""{EV},
        ans AS (SELECT a.event_id AS x, b.event_id AS y FROM ev a JOIN ev b ON a.user_id = b.user_id AND b.pos >= a.pos + 2 WHERE a.event_type = 'signup' AND b.event_type = 'error')"""),
    Workload("ag_regex_graph", A.transition_graph, "signup(x), error(y), x -[then.then?]-> y", f"""{TG},
        two AS (SELECT a, b FROM tr UNION SELECT p.a, q.b FROM tr p JOIN tr q ON q.a = p.b),
        ans AS (SELECT a AS x, b AS y FROM two JOIN nd v ON v.node = a AND v.t = 'signup' JOIN nd w ON w.node = b AND w.t = 'error')"""),
    Workload("ag_regex_epsilon", A.transition_graph, "view(x), x -[(then.then)?]-> y, view(y)", f"""{TG},
        ans AS (SELECT node AS x, node AS y FROM nd WHERE t = 'view' UNION SELECT p.a, q.b FROM tr p JOIN tr q ON q.a = p.b JOIN nd v ON v.node = p.a AND v.t = 'view' JOIN nd w ON w.node = q.b AND w.t = 'view')"""),
    Workload("ag_exists", A.supply_dag, MOTIVE + ", exists t", MOTIVE_SQL),
    Workload("ag_exists_tree", A.geo_order_tree, "type:customer(x), priority=1(y), flag=R(l), status=F(w), x -> y, y -> l, x -> w, exists y, exists w", TREE_SQL),
    Workload("ag_disconnected", A.supply_dag, "type:supplier(x), region=1(z), x -[located]-> z, word:ring(t), brand=Brand#11(y), y -> t", f"""
        ans AS (SELECT s_suppkey AS x, s_nationkey AS z, p_partkey AS y, p_partkey AS t FROM supplier JOIN nation ON n_nationkey = s_nationkey AND n_regionkey = 1
        JOIN part ON p_brand = 'Brand#11' AND {RING})"""),
    Workload("ag_polytree", A.trade_dag, "type:order(o), type:supplier(s), flag=R(l), o -> l, s -> l, l -> p", f"""{LN},
        ans AS (SELECT l_orderkey AS o, l_suppkey AS s, line AS l, l_partkey AS p FROM ln WHERE l_returnflag = 'R')"""),
    Workload("ag_child_any", A.supply_dag, "type:supplier(x), type:part(y), x -> y", f"{SP}, ans AS (SELECT s AS x, p AS y FROM sp)"),
    Workload("ag_feature", A.supply_dag, "x -[located]-> y", "ans AS (SELECT s_suppkey AS x, s_nationkey AS y FROM supplier)"),
    Workload("ag_label_multi", A.geo_order_tree, "type:order(x), status=F(x), priority=1(x)", "ans AS (SELECT o_orderkey AS x FROM orders WHERE o_orderstatus = 'F' AND o_orderpriority LIKE '1%')"),
    Workload("ag_descendant_S", A.event_sequences, "error(x), signup(y), x =+> y", f"""{EV},
        ans AS (SELECT a.event_id AS x, b.event_id AS y FROM ev a JOIN ev b ON a.user_id = b.user_id AND a.pos < b.pos WHERE a.event_type = 'error' AND b.event_type = 'signup')"""),
    Workload("ag_descendant_T", A.geo_order_tree, "type:nation(x), priority=2(y), x =+> y", """
        ans AS (SELECT c_nationkey AS x, o_orderkey AS y FROM orders JOIN customer ON c_custkey = o_custkey WHERE o_orderpriority LIKE '2%')"""),
    Workload("ag_descendant_D", A.supply_dag, "type:supplier(x), word:ring(y), x =+> y", f"""{SP}, ans AS (SELECT s AS x, p AS y FROM sp JOIN part ON p_partkey = p WHERE {RING})"""),
    Workload("ag_descendant_G", A.transition_graph, "signup(x), x =+> x2, signup(x2)", f"""{TG},
        cl AS (SELECT a, b FROM tr JOIN nd ON node = a AND t = 'signup' UNION SELECT cl.a, tr.b FROM cl JOIN tr ON tr.a = cl.b),
        ans AS (SELECT a AS x, b AS x2 FROM cl JOIN nd ON node = b AND t = 'signup')"""),
    Workload("ag_tree_ordered", A.document_trees, "lang=en(x), word:the(y), word:of(z), x -> y, x -> z", f"""{DOC},
        ans AS (SELECT a.doc_id AS x, a.number AS y, b.number AS z FROM dw a JOIN dw b ON a.doc_id = b.doc_id AND a.line_no < b.line_no
        WHERE list_contains(a.words, 'the') AND list_contains(b.words, 'of'))""", lambda q: q.order("y", "z")),
    Workload("ag_conversation", A.conversation_sequences, "role:user(x), role:assistant(y), role:user(z), word:the(z), x -> y, y =+> z", r"""
        cv AS (SELECT *, conv_id * 1024 + turn AS number, row_number() OVER (PARTITION BY conv_id ORDER BY turn) AS pos FROM conversations),
        ans AS (SELECT a.number AS x, b.number AS y, c.number AS z FROM cv a JOIN cv b ON a.conv_id = b.conv_id AND b.pos = a.pos + 1 JOIN cv c ON c.conv_id = b.conv_id AND c.pos > b.pos
        WHERE a.role = 'user' AND b.role = 'assistant' AND c.role = 'user' AND list_contains(regexp_split_to_array(lower(c.text), '[^\p{L}\p{N}]+'), 'the'))"""),
    Workload("ag_quality_benchmark", A.document_trees, "type:document(x), quality=1(x), bench:any(x)", """
        ans AS (SELECT DISTINCT d.doc_id AS x FROM documents d JOIN labels l ON l.doc_id = d.doc_id AND l.quality = 1 JOIN benchmark b ON contains(d.text, b.text))"""),
    Workload("ag_session_funnel", A.session_sequences, "view(x), purchase(y), x =+> y", """
        gp AS (SELECT *, CASE WHEN ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS cut FROM events),
        se AS (SELECT *, sum(cut) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS pos FROM gp),
        ans AS (SELECT a.event_id AS x, b.event_id AS y FROM se a JOIN se b ON a.user_id = b.user_id AND a.s = b.s AND a.pos < b.pos WHERE a.event_type = 'view' AND b.event_type = 'purchase')"""),
    Workload("ag_value_root", A.valued_root, "type:root(x), type:region(y), type:region(z), x -> y, x -> z, y.num = z.num", """
        ans AS (SELECT 0 AS x, a.r_regionkey AS y, b.r_regionkey AS z FROM region a JOIN region b ON a.r_regionkey // 2 = b.r_regionkey // 2)"""),
    Workload("ag_value_orders", A.geo_order_tree, "type:customer(x), priority=1(y), priority=2(z), x -> y, x -> z, y.num < z.num", """
        ans AS (SELECT a.o_custkey AS x, a.o_orderkey AS y, b.o_orderkey AS z FROM orders a JOIN orders b ON a.o_custkey = b.o_custkey AND a.o_totalprice < b.o_totalprice
        WHERE a.o_orderpriority LIKE '1%' AND b.o_orderpriority LIKE '2%')"""),
    Workload("ag_value_parts", A.supply_dag, "type:part(x), brand=Brand#11(x), type:part(y), brand=Brand#12(y), x -> t, x.num = y.num", """
        ans AS (SELECT a.p_partkey AS x, b.p_partkey AS y, a.p_partkey AS t FROM part a JOIN part b ON a.p_retailprice = b.p_retailprice WHERE a.p_brand = 'Brand#11' AND b.p_brand = 'Brand#12')"""),
    Workload("ag_value_differ", A.valued_root, "type:region(x), type:region(y), x.num != y.num, x.num <= y.num", """
        ans AS (SELECT a.r_regionkey AS x, b.r_regionkey AS y FROM region a JOIN region b ON a.r_regionkey // 2 < b.r_regionkey // 2)"""),
    Workload("ag_self_reach", A.transition_graph, "x =+> x", f"""{TG},
        cl AS (SELECT a, b FROM tr UNION SELECT cl.a, tr.b FROM cl JOIN tr ON tr.a = cl.b), ans AS (SELECT a AS x FROM cl WHERE a = b)"""),
    Workload("ag_cyclic_on_sequences", A.event_sequences, "view(x), x =+> y, y =+> x", "ans AS (SELECT 0 AS x, 0 AS y WHERE false)"),
    Workload("ag_cyclic_on_dag", A.supply_dag, "x -> y, y =+> z, z -> x", "ans AS (SELECT 0 AS x, 0 AS y, 0 AS z WHERE false)"),
    Workload("ag_empty_slot", A.supply_dag, "type:supplier(x), nothing(y), x -> y", "ans AS (SELECT 0 AS x, 0 AS y WHERE false)"),
    Workload("ag_unlabeled", A.transition_graph, "x -> y", f"{TG}, ans AS (SELECT a AS x, b AS y FROM tr)"),
    Workload("ag_contains", A.supply_dag, "type:supplier(x), type:part(y), x -> y", f"{SP}, ans AS (SELECT s AS x, p AS y FROM sp JOIN part ON p_partkey = p WHERE p_name LIKE '%ing%')", lambda q: q.contains("y", "ing")),
    Workload("ag_descendant_deep_T", A.geo_order_tree, "type:region(x), flag=R(y), x =+> y", f"""{LN},
        ans AS (SELECT n_regionkey AS x, line AS y FROM ln JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey JOIN nation ON n_nationkey = c_nationkey WHERE l_returnflag = 'R')"""),
    Workload("ag_descendant_deep_D", A.trade_dag, "type:nation(x), type:part(y), x =+> y", f"""{LN},
        ans AS (SELECT c_nationkey AS x, l_partkey AS y FROM ln JOIN orders ON l_orderkey = o_orderkey JOIN customer ON c_custkey = o_custkey
        UNION SELECT s_nationkey, l_partkey FROM ln JOIN supplier ON s_suppkey = l_suppkey)"""),
    Workload("ag_dag_on_seq_parts", A.event_sequences, "signup(x), error(w), x -> m, m -> p, x =+> w, w =+> p, signup(a), signup(b), a -> b", f"""{EV},
        one AS (SELECT a.event_id AS x, b.event_id AS m, c.event_id AS p, b.event_id AS w FROM ev a JOIN ev b ON a.user_id = b.user_id AND b.pos = a.pos + 1
        JOIN ev c ON a.user_id = c.user_id AND c.pos = a.pos + 2 WHERE a.event_type = 'signup' AND b.event_type = 'error'),
        two AS (SELECT c.event_id AS a, d.event_id AS b FROM ev c JOIN ev d ON c.user_id = d.user_id AND d.pos = c.pos + 1 WHERE c.event_type = 'signup' AND d.event_type = 'signup'),
        ans AS (SELECT * FROM one, two)"""),
    Workload("ag_dag_ordered", A.document_trees, "lang=en(x), word:the(y), word:of(z), x -> y, x -> z, y.text != z.text", f"""{DOC},
        ans AS (SELECT a.doc_id AS x, a.number AS y, b.number AS z FROM dw a JOIN dw b ON a.doc_id = b.doc_id AND a.line_no < b.line_no AND a.line <> b.line
        WHERE list_contains(a.words, 'the') AND list_contains(b.words, 'of'))""", lambda q: q.order("y", "z")),
    Workload("ag_toxic_benchmark", A.document_trees, "type:document(x), quality=1(x), toxic=0(x), bench:any(x)", """
        ans AS (SELECT DISTINCT d.doc_id AS x FROM documents d JOIN labels l ON l.doc_id = d.doc_id AND l.quality = 1 AND l.toxic = 0 JOIN benchmark b ON contains(d.text, b.text))"""),
    Workload("ag_words_in_line", A.document_trees, "lang=de(x), word:und(y), word:der(y), x =+> y", r"""
        gl AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) - 1 AS line_no FROM documents WHERE lang = 'de'),
        gw AS (SELECT doc_id, doc_id * 1048576 + line_no AS number, regexp_split_to_array(lower(line), '[^\p{L}\p{N}]+') AS words FROM gl),
        ans AS (SELECT doc_id AS x, number AS y FROM gw WHERE list_contains(words, 'und') AND list_contains(words, 'der'))"""),
]
BY_NAME = {w.name: w for w in WORKLOADS}


def queries() -> dict:
    out = {}
    for w in WORKLOADS:
        out[f"{w.name}_candidates"] = w.candidates
        if w.linked():
            out[f"{w.name}_links"] = w.links
    return out


def oracles() -> dict[str, str]:
    out = {}
    for w in WORKLOADS:
        out[f"{w.name}_candidates"] = w.candidates_sql()
        if w.linked():
            out[f"{w.name}_links"] = w.links_sql()
    return out
