"""The registry of the library's own queries: workloads, what is read off answer graphs, baselines, measures and operators."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import workloads as wl
from .model import KIND_SHIFT, LOCAL
from .operators import baselines, explore, general, measures, reduce
from .registry import O, Q, entry
from .sources import adapters as A
from .storage import fresh_folder


def local(c: str, name: str | None = None):
    return F.col(c).bitwiseAND(F.lit(LOCAL)).alias(name or c)


def graph(spark: SparkSession, sf_dir: str, name: str = "ag_motivating"):
    return wl.BY_NAME[name].graph(spark, sf_dir)


def db(spark: SparkSession, sf_dir: str, adapter=A.supply_dag):
    return wl.database(adapter, spark, sf_dir)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = graph(spark, sf_dir)
    nodes = g.candidates(local=True).select("var", "node_id", F.lit(None).cast("string").alias("dst_var"), F.lit(None).cast("long").alias("dst"))
    return nodes.unionByName(g.link_rows(local=True).select(F.col("src_var").alias("var"), F.col("src").alias("node_id"), "dst_var", "dst"))


def ids_of(spark, kind: int, *numbers: int) -> DataFrame:
    return spark.createDataFrame([((kind << KIND_SHIFT) + n,) for n in numbers], "node_id long")


ANS = f"WITH {wl.MOTIVE_SQL} "
FUNNEL = f"WITH {wl.BY_NAME['ag_seq_funnel'].answers} "

@entry("ag_motivating_count", ANS + "SELECT CAST(count(*) AS BIGINT) AS n_answers FROM ans")
def _(s, d):
    return graph(s, d).count_answers().select(F.col("n_answers").cast("long"))


@entry("ag_answers", ANS + "SELECT CAST(x AS BIGINT) AS x, CAST(y AS BIGINT) AS y, CAST(z AS BIGINT) AS z, CAST(t AS BIGINT) AS t FROM ans")
def _(s, d):
    return graph(s, d).answers().select(*[local(c) for c in "xyzt"])


@entry("ag_seq_funnel_count", FUNNEL + "SELECT CAST(count(*) AS BIGINT) AS n_answers FROM ans")
def _(s, d):
    return graph(s, d, "ag_seq_funnel").count_answers().select(F.col("n_answers").cast("long"))


@entry("ag_marginals", FUNNEL + " UNION ALL ".join(f"SELECT '{v}' AS var, CAST({v} AS BIGINT) AS node_id, CAST(count(*) AS BIGINT) AS n_answers FROM ans GROUP BY {v}" for v in "xyz"))
def _(s, d):
    return graph(s, d, "ag_seq_funnel").marginals().select("var", local("node_id"), F.col("n_answers").cast("long"))


@entry("ag_bottlenecks", ANS + ", m AS (" + " UNION ALL ".join(f"SELECT '{v}' AS var, CAST({v} AS BIGINT) AS node_id, CAST(count(*) AS BIGINT) AS n FROM ans GROUP BY {v}" for v in "xyzt") + ") SELECT var, node_id, n AS n_answers FROM m WHERE n >= 0.02 * (SELECT count(*) FROM ans)")
def _(s, d):
    return graph(s, d).bottlenecks(0.02).select("var", local("node_id"), F.col("n_answers").cast("long"))


@entry("ag_is_instantiation", ANS + "SELECT CAST(x AS BIGINT) AS x, CAST(y AS BIGINT) AS y FROM ans WHERE y % 2 = 0")
def _(s, d):
    g = graph(s, d)
    rows = g.answers().where(F.col("y") % 2 == 0)
    wrong = rows.withColumn("z", F.col("x"))  # a supplier is no nation
    return g.is_instantiation(rows.unionByName(wrong)).select(local("x"), local("y"))


@entry("ag_sizes", ANS + "SELECT 'slot ' || v AS part, CAST(n AS BIGINT) AS n FROM (" + " UNION ALL ".join(f"SELECT '{v}' AS v, count(DISTINCT {v}) AS n FROM ans" for v in "xyzt") + ") UNION ALL " + " UNION ALL ".join(f"SELECT 'link {a} {b}', CAST(count(*) AS BIGINT) FROM (SELECT DISTINCT {a}, {b} FROM ans)" for a, b in ("xy", "xz", "yt")))
def _(s, d):
    return measures.sizes(graph(s, d))


@entry("ag_sharing_factor", ANS + ", z AS (SELECT (SELECT count(DISTINCT x) + count(DISTINCT y) + count(DISTINCT z) + count(DISTINCT t) FROM ans) + (SELECT count(*) FROM (SELECT DISTINCT x, y FROM ans)) + (SELECT count(*) FROM (SELECT DISTINCT x, z FROM ans)) + (SELECT count(*) FROM (SELECT DISTINCT y, t FROM ans)) AS size) SELECT CAST((SELECT count(*) FROM ans) AS BIGINT) AS n_answers, CAST(size AS BIGINT) AS size, round((SELECT count(*) FROM ans) * 4 / size, 6) AS factor FROM z")
def _(s, d):
    return measures.sharing_factor(graph(s, d)).select("n_answers", F.col("size").cast("long"), "factor")


@entry("ag_chain_binomial", "SELECT CAST(sum(n * (n - 1) * (n - 2) * (n - 3) / 24) AS BIGINT) AS n_answers FROM (SELECT CAST(count(*) AS HUGEINT) AS n FROM events GROUP BY user_id)")
def _(s, d):
    q = wl.parse_query("a =+> b, b =+> c, c =+> e")
    return reduce.build_tree(db(s, d, A.event_sequences), q).count_answers().select(F.col("n_answers").cast("long"))


@entry("ag_tree_paths_strategy", wl.BY_NAME["ag_tree_tree"].candidates_sql())
def _(s, d):
    w = wl.BY_NAME["ag_tree_tree"]
    return reduce.build_tree(db(s, d, w.database), w.query, strategy="paths").candidates(local=True)


VALUE = "type:region(x), type:region(y), x.num = y.num"


@entry("ag_value_exact", "SELECT CAST(a.r_regionkey AS BIGINT) AS x, CAST(b.r_regionkey AS BIGINT) AS y FROM region a JOIN region b ON a.r_regionkey // 2 = b.r_regionkey // 2")
def _(s, d):
    return general.build_values(db(s, d, A.geo_order_tree), wl.parse_query(VALUE)).answers().select(local("x"), local("y"))


@entry("ag_value_coarse", "SELECT 'x' AS var, CAST(r_regionkey AS BIGINT) AS node_id FROM region UNION ALL SELECT 'y', CAST(r_regionkey AS BIGINT) FROM region")
def _(s, d):
    return general.build_values(db(s, d, A.geo_order_tree), wl.parse_query(VALUE), "coarsen").candidates(local=True)


@entry("search_top", ANS + ", c AS (SELECT z, count(DISTINCT x) AS n FROM ans GROUP BY z) SELECT CAST(z AS BIGINT) AS node_id, CAST(n AS BIGINT) AS degree FROM c WHERE n = (SELECT max(n) FROM c)")
def _(s, d):
    return explore.top_by_degree(graph(s, d), "z", "x").select(local("node_id"), "degree")


@entry("search_having", ANS + "SELECT CAST(z AS BIGINT) AS node_id, CAST(count(DISTINCT x) AS BIGINT) AS degree FROM ans GROUP BY z HAVING count(DISTINCT x) >= 2")
def _(s, d):
    return explore.having_degree(graph(s, d), "z", "x", ">=", 2).select(local("node_id"), "degree")


@entry("base_flat", ANS + "SELECT CAST(x AS BIGINT) AS x, CAST(y AS BIGINT) AS y, CAST(z AS BIGINT) AS z, CAST(t AS BIGINT) AS t FROM ans")
def _(s, d):
    return baselines.flat(db(s, d), wl.BY_NAME["ag_motivating"].query).select(*[local(c) for c in "xyzt"])


@entry("base_projected", wl.BY_NAME["ag_motivating"].links_sql())
def _(s, d):
    return baselines.flat_projected(db(s, d), wl.BY_NAME["ag_motivating"].query).link_rows(local=True)


def locals_of(c: str):
    return F.transform(F.sort_array(c), lambda n: n.bitwiseAND(F.lit(LOCAL)))


@entry("base_nested", ANS + "SELECT CAST(x AS BIGINT) AS x, " + ", ".join(f"array_to_string(list_sort(list(DISTINCT CAST({v} AS BIGINT))), ',') AS {v}" for v in "yzt") + " FROM ans GROUP BY x")
def _(s, d):
    nested = baselines.nested_group(db(s, d), wl.BY_NAME["ag_motivating"].query, "x")
    return nested.select(local("x"), *[F.array_join(locals_of(v).cast("array<string>"), ",").alias(v) for v in "yzt"])


@entry("base_assignments", ANS + "SELECT CAST(x AS BIGINT) || '/' || CAST(y AS BIGINT) || '/' || CAST(z AS BIGINT) || '/' || CAST(t AS BIGINT) AS assignment FROM ans")
def _(s, d):
    rows = baselines.assignments(db(s, d), wl.BY_NAME["ag_motivating"].query)
    return rows.select(F.concat_ws("/", *[F.col(f"assignment.{v}").bitwiseAND(F.lit(LOCAL)).cast("string") for v in "xyzt"]).alias("assignment"))


@entry("search_ge70", ANS + "SELECT CAST(x AS BIGINT) AS node_id, CAST(count(DISTINCT y) AS BIGINT) AS degree FROM ans GROUP BY x HAVING count(DISTINCT y) >= 70")
def _(s, d):
    return explore.having_degree(graph(s, d), "x", "y", ">=", 70).select(local("node_id"), "degree")


@entry("search_by_answers", ANS + "SELECT CAST(z AS BIGINT) AS node_id, round(avg(s_acctbal), 4) AS avg, CAST(count(*) AS BIGINT) AS count FROM ans JOIN supplier ON s_suppkey = x GROUP BY z")
def _(s, d):
    """Each supplier counts once for every answer that it is in."""
    rows = explore.aggregate(graph(s, d), "z", "x", "avg", "count", weight="answers")
    return rows.select(local("node_id"), F.round("avg", 4).alias("avg"), F.col("count").cast("long"))


@entry("search_scan", ANS + "SELECT DISTINCT CAST(y AS BIGINT) AS node_id, p_name AS text FROM ans JOIN part ON p_partkey = y WHERE p_retailprice > 1500")
def _(s, d):
    return explore.scan(graph(s, d), "y", "num > 1500", "num").select(local("node_id"), "text")


@entry("search_compare", ANS + ", b AS (SELECT DISTINCT y FROM ans JOIN part ON p_partkey = y WHERE p_brand = 'Brand#11') SELECT DISTINCT CAST(ans.y AS BIGINT) AS node_id, CASE WHEN b.y IS NULL THEN 'left' ELSE 'both' END AS side FROM ans LEFT JOIN b ON b.y = ans.y")
def _(s, d):
    g = graph(s, d)
    return explore.compare(g, explore.refine(g, {"y": ["brand=Brand#11"]})).where("var = 'y'").select(local("node_id"), "side")


@entry("search_avg_min_max", ANS + "SELECT CAST(x AS BIGINT) AS node_id, round(avg(p_retailprice), 4) AS avg, round(min(p_retailprice), 4) AS min, round(max(p_retailprice), 4) AS max, CAST(count(*) AS BIGINT) AS count FROM (SELECT DISTINCT x, y FROM ans) JOIN part ON p_partkey = y GROUP BY x")
def _(s, d):
    rows = explore.aggregate(graph(s, d), "x", "y", "avg", "min", "max", "count")
    return rows.select(local("node_id"), *[F.round(c, 4).alias(c) for c in ("avg", "min", "max")], F.col("count").cast("long"))


@entry("search_common", ANS + "SELECT CAST(y AS BIGINT) AS other_id FROM ans WHERE x = 1 INTERSECT SELECT y FROM ans WHERE x = 2")
def _(s, d):
    a, b = ((A.SUPPLIER << KIND_SHIFT) + k for k in (1, 2))
    return explore.common(graph(s, d), a, b, "x", "y").select(local("other_id"))


@entry("search_difference", ANS + "SELECT CAST(y AS BIGINT) AS other_id FROM ans WHERE x = 1 EXCEPT SELECT y FROM ans WHERE x = 2")
def _(s, d):
    a, b = ((A.SUPPLIER << KIND_SHIFT) + k for k in (1, 2))
    return explore.difference(graph(s, d), a, b, "x", "y").select(local("other_id"))


@entry("browse_summary", ANS + "SELECT CAST(x AS BIGINT) AS node_id, any_value(s_name) AS caption, CAST(count(DISTINCT y) AS BIGINT) AS n_y, CAST(count(DISTINCT z) AS BIGINT) AS n_z FROM ans JOIN supplier ON s_suppkey = x GROUP BY x")
def _(s, d):
    return explore.browse(graph(s, d), "x").select(local("node_id"), "caption", "n_y", "n_z")


@entry("browse_follow", ANS + "SELECT DISTINCT CAST(y AS BIGINT) AS node_id FROM ans WHERE x IN (3, 4)")
def _(s, d):
    return explore.follow(graph(s, d), "x", ids_of(s, A.SUPPLIER, 3, 4), "y").select(local("node_id"))


@entry("browse_subtree", "SELECT CAST(n_nationkey AS BIGINT) AS root, CAST(count(*) AS BIGINT) AS n FROM (SELECT c_nationkey AS n_nationkey FROM customer UNION ALL SELECT c_nationkey FROM orders JOIN customer ON c_custkey = o_custkey UNION ALL SELECT c_nationkey FROM lineitem JOIN orders ON o_orderkey = l_orderkey JOIN customer ON c_custkey = o_custkey) WHERE n_nationkey IN (2, 5) GROUP BY n_nationkey")
def _(s, d):
    below = explore.subtree(db(s, d, A.geo_order_tree), ids_of(s, A.NATION, 2, 5))
    return below.groupBy(local("root")).agg(F.count("*").alias("n"))


VIEW = ANS + ", k AS (SELECT x FROM ans GROUP BY x HAVING count(DISTINCT y) >= 70), r AS (SELECT * FROM ans WHERE x IN (SELECT x FROM k)) "
FROM_R = " UNION ALL ".join(f"SELECT DISTINCT '{v}' AS var, CAST({v} AS BIGINT) AS node_id FROM r" for v in "xyzt")


@entry("view_restrict", VIEW + FROM_R)
def _(s, d):
    g = graph(s, d)
    return explore.restrict(g, "x", explore.having_degree(g, "x", "y", ">=", 70)).candidates(local=True)


@entry("hide_slot", ANS + "SELECT 'x' AS src_var, 't' AS dst_var, CAST(x AS BIGINT) AS src, CAST(t AS BIGINT) AS dst FROM (SELECT DISTINCT x, t FROM ans) UNION ALL SELECT 'x', 'z', x, z FROM (SELECT DISTINCT x, z FROM ans)")
def _(s, d):
    return explore.hide(graph(s, d), "y").link_rows(local=True)


@entry("cluster_by", ANS + "SELECT CAST(n_regionkey AS BIGINT) AS region, CAST(count(DISTINCT x) AS BIGINT) AS n_members FROM ans JOIN nation ON n_nationkey = z GROUP BY n_regionkey")
def _(s, d):
    return explore.cluster(graph(s, d), "x", regions(graph(s, d)))[0]


def regions(g) -> DataFrame:
    by = explore.neighbours(g, "x", "z").join(g.db.nodes.select(F.col("node_id").alias("other_id"), F.col("num").cast("long").alias("region")), "other_id")
    return by.select("node_id", "region")


@entry("cluster_links", ANS + "SELECT CAST(n_regionkey AS BIGINT) AS region, CAST(y AS BIGINT) AS other_id, CAST(count(DISTINCT x) AS BIGINT) AS n_links FROM ans JOIN nation ON n_nationkey = z GROUP BY n_regionkey, y")
def _(s, d):
    g = graph(s, d)
    return explore.cluster(g, "x", regions(g))[1]["y"].select("region", local("other_id"), "n_links")


@entry("cluster_lang_source", "SELECT d.lang, d.source, CAST(count(DISTINCT d.doc_id) AS BIGINT) AS n_members FROM documents d JOIN labels l ON l.doc_id = d.doc_id AND l.quality = 1 JOIN benchmark b ON contains(d.text, b.text) GROUP BY ALL")
def _(s, d):
    g = graph(s, d, "ag_quality_benchmark")
    named = g.db.labels.where("label LIKE 'lang=%' OR label LIKE 'source=%'").join(g.slots["x"], "node_id", "left_semi")
    pick = lambda what: F.max(F.when(F.col("label").startswith(what), F.substring("label", len(what) + 1, 1000)))
    return explore.cluster(g, "x", named.groupBy("node_id").agg(pick("lang=").alias("lang"), pick("source=").alias("source")))[0]


@entry("cascade_save_load", wl.BY_NAME["ag_motivating"].links_sql())
def _(s, d):
    where = fresh_folder(s, "saved")
    explore.save(graph(s, d), where)
    return explore.load(s, where).link_rows(local=True)


@entry("cascade_as_database", ANS + "SELECT DISTINCT 'x' AS var, CAST(x AS BIGINT) AS node_id FROM ans UNION ALL SELECT DISTINCT 'y', CAST(y AS BIGINT) FROM ans")
def _(s, d):
    again = explore.as_database(graph(s, d))
    return reduce.build_tree(again, wl.parse_query("slot:x(x), slot:y(y), x -[x_y]-> y")).candidates(local=True)


@entry("cascade_refine", ANS + ", r AS (SELECT ans.* FROM ans JOIN part ON p_partkey = y WHERE p_brand = 'Brand#11') " + FROM_R)
def _(s, d):
    return explore.refine(graph(s, d), {"y": ["brand=Brand#11"]}).candidates(local=True)


@entry("cascade_extend", ANS + ", r AS (SELECT ans.x, ans.y, ans.z, ans.t, s_suppkey AS o FROM ans JOIN part ON p_partkey = y JOIN sp ON sp.p = y JOIN supplier ON s_suppkey = sp.s AND s_nationkey = 3 WHERE p_brand = 'Brand#11') " + " UNION ALL ".join(f"SELECT DISTINCT '{v}' AS var, CAST({v} AS BIGINT) AS node_id FROM r" for v in "xyzto"))
def _(s, d):
    """The base query with a new variable and new edges: parts that a supplier of nation 3 supplies too."""
    base = db(s, d)
    named = base.labels.where(F.col("node_id") == (A.NATION << KIND_SHIFT) + 3).where("label = 'type:nation'").select("node_id", F.lit("nation:3").alias("label"))
    from dataclasses import replace

    g = wl.BY_NAME["ag_motivating"].graph(s, d)
    g = replace(g, db=replace(g.db, labels=g.db.labels.unionByName(named)))
    return explore.extend(g, "brand=Brand#11(y), type:supplier(o), o -> y, o -[located]-> k, nation:3(k)").candidates(local=True).where("var <> 'k'")


@entry("construct_nested", ANS + "SELECT CAST(x AS BIGINT) AS node_id, string_agg(y || ':' || ts, ',' ORDER BY y) AS y, max(zs) AS z FROM (SELECT x, y, string_agg(DISTINCT t::VARCHAR, ' ') AS ts, string_agg(DISTINCT z::VARCHAR, ' ') AS zs FROM ans GROUP BY x, y) GROUP BY x")
def _(s, d):
    """Suppliers with their parts, each with its names: built from links."""
    id_ = lambda r: r["node_id"].bitwiseAND(F.lit(LOCAL)).cast("string")
    rows = explore.construct(graph(s, d), "x")
    parts = F.array_join(F.transform("y", lambda y: F.concat(id_(y), F.lit(":"), F.array_join(F.transform(y["t"], id_), " "))), ",")
    return rows.select(local("node_id"), parts.alias("y"), F.array_join(F.transform("z", id_), " ").alias("z"))


from . import catalog_relational, catalog_studies  # noqa: E402, F401


def queries() -> dict:
    return wl.queries() | Q


def oracles() -> dict[str, str]:
    return wl.oracles() | O
