"""Registered relational operators, sources, functions and streams."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import workloads as wl
from .catalog import ANS, db, graph, local
from .functions.columns import DocumentNodes, log_sum_exp, path_matches
from .functions.vectors import cosine
from .operators import relational as R
from .registry import entry
from .sources import adapters as A
from .storage import fresh_folder
from .streaming import replay

# ---- joins

@entry("op_join_asof", "WITH c AS (SELECT * FROM events WHERE event_type = 'click'), v AS (SELECT * FROM events WHERE event_type = 'view') SELECT c.event_id, coalesce(max(v.event_id) FILTER (v.ts = (SELECT max(u.ts) FROM v u WHERE u.user_id = c.user_id AND u.ts <= c.ts)), -1) AS view_id FROM c LEFT JOIN v ON v.user_id = c.user_id AND v.ts <= c.ts GROUP BY c.event_id, c.user_id, c.ts")
def _(s, d):
    """The last view at or before each click."""
    ev = A.read(s, d, "events")
    rows = R.as_of(ev.where("event_type = 'click'").select("event_id", "user_id", "ts"), ev.where("event_type = 'view'"), ["user_id"], "ts", "event_id", "view_id")
    return rows.select("event_id", F.coalesce("view_id", F.lit(-1)).alias("view_id"))


@entry("op_join_interval", "WITH i AS (SELECT p_partkey, p_retailprice - 0.5 AS low, p_retailprice + 0.5 AS high FROM part WHERE p_size = 7) SELECT i.p_partkey, CAST(count(*) AS BIGINT) AS n FROM i JOIN part p ON p.p_retailprice >= i.low AND p.p_retailprice < i.high GROUP BY i.p_partkey")
def _(s, d):
    """Parts with the number of parts priced within half a unit of theirs, by bins."""
    part = A.read(s, d, "part")
    around = part.where("p_size = 7").select("p_partkey", (F.col("p_retailprice") - 0.5).alias("low"), (F.col("p_retailprice") + 0.5).alias("high"))
    return R.in_intervals(part.select("p_retailprice"), "p_retailprice", around, "low", "high", 1.0).groupBy("p_partkey").agg(F.count("*").alias("n"))


@entry("op_join_semi_anti", "SELECT 'with' AS kind, CAST(count(*) AS BIGINT) AS n FROM customer WHERE c_custkey IN (SELECT o_custkey FROM orders) UNION ALL SELECT 'without', CAST(count(*) AS BIGINT) FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")
def _(s, d):
    customer, bought = A.read(s, d, "customer"), A.read(s, d, "orders").select(F.col("o_custkey").alias("c_custkey")).distinct()
    count = lambda how, name: customer.join(bought, "c_custkey", how).agg(F.count("*").alias("n")).select(F.lit(name).alias("kind"), "n")
    return count("left_semi", "with").unionByName(count("left_anti", "without"))


@entry("op_join_outer_null_safe", "WITH a AS (SELECT doc_id, quality FROM labels WHERE doc_id % 2 = 0), b AS (SELECT doc_id, CASE WHEN toxic = 1 THEN NULL ELSE quality END AS quality FROM labels WHERE doc_id % 3 = 0) SELECT coalesce(a.doc_id, b.doc_id) AS doc_id, (a.quality IS NOT DISTINCT FROM b.quality) AS same FROM a FULL JOIN b ON a.doc_id = b.doc_id")
def _(s, d):
    labels = A.read(s, d, "labels")
    a = labels.where("doc_id % 2 = 0").select("doc_id", "quality")
    b = labels.where("doc_id % 3 = 0").select("doc_id", F.when(F.col("toxic") != 1, F.col("quality")).alias("other"))
    return a.join(b, "doc_id", "full").select("doc_id", F.col("quality").eqNullSafe(F.col("other")).alias("same"))


@entry("op_set_operations", "SELECT 'both' AS part, CAST(count(*) AS BIGINT) AS n FROM (SELECT c_nationkey FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL SELECT 'all but one each', CAST(count(*) AS BIGINT) FROM (SELECT c_nationkey FROM customer EXCEPT ALL SELECT s_nationkey FROM supplier) UNION ALL SELECT 'any', CAST(count(*) AS BIGINT) FROM (SELECT c_nationkey FROM customer UNION SELECT s_nationkey FROM supplier)")
def _(s, d):
    a, b = A.read(s, d, "customer").select("c_nationkey"), A.read(s, d, "supplier").select("s_nationkey")
    rows = {"both": a.intersect(b), "all but one each": a.exceptAll(b), "any": a.union(b).distinct()}
    return A.union(*[df.agg(F.count("*").alias("n")).select(F.lit(k).alias("part"), "n") for k, df in rows.items()])


# ---- aggregations and windows

@entry("op_rollup", "SELECT l_returnflag, l_linestatus, CAST(count(*) AS BIGINT) AS n, round(sum(l_quantity), 2) AS quantity FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def _(s, d):
    return A.read(s, d, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 2).alias("quantity"))


@entry("op_cube", "SELECT lang, source, CAST(grouping(lang) AS BIGINT) AS all_langs, CAST(count(*) AS BIGINT) AS n FROM documents GROUP BY CUBE (lang, source)")
def _(s, d):
    return A.read(s, d, "documents").cube("lang", "source").agg(F.grouping("lang").cast("long").alias("all_langs"), F.count("*").alias("n"))


@entry("op_grouping_sets", "SELECT c_mktsegment, coalesce(c_nationkey, -1) AS c_nationkey, CAST(count(*) AS BIGINT) AS n FROM customer GROUP BY GROUPING SETS ((c_mktsegment), (c_nationkey), ())")
def _(s, d):
    rows = A.read(s, d, "customer").groupingSets([["c_mktsegment"], ["c_nationkey"], []], "c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"))
    return rows.select("c_mktsegment", F.coalesce("c_nationkey", F.lit(-1)).alias("c_nationkey"), "n")


@entry("op_pivot", "SELECT user_id, CAST(count(*) FILTER (event_type = 'view') AS BIGINT) AS view, CAST(count(*) FILTER (event_type = 'click') AS BIGINT) AS click, CAST(count(*) FILTER (event_type = 'purchase') AS BIGINT) AS purchase FROM events GROUP BY user_id")
def _(s, d):
    return A.read(s, d, "events").groupBy("user_id").pivot("event_type", ["view", "click", "purchase"]).agg(F.count(F.lit(1))).na.fill(0)


@entry("op_aggregates", "SELECT c_nationkey, CAST(count(DISTINCT c_mktsegment) AS BIGINT) AS segments, max_by(c_custkey, c_acctbal) AS richest, min_by(c_custkey, c_acctbal) AS poorest, bool_or(c_acctbal < 0) AS owes, array_to_string(list_sort(list(DISTINCT c_mktsegment)), '|') AS names, CAST(count(*) FILTER (c_acctbal > 0) AS BIGINT) AS positive FROM customer GROUP BY c_nationkey")
def _(s, d):
    return A.read(s, d, "customer").groupBy("c_nationkey").agg(
        F.countDistinct("c_mktsegment").alias("segments"), F.max_by("c_custkey", "c_acctbal").alias("richest"), F.min_by("c_custkey", "c_acctbal").alias("poorest"),
        F.bool_or(F.col("c_acctbal") < 0).alias("owes"), F.array_join(F.sort_array(F.collect_set("c_mktsegment")), "|").alias("names"), F.count_if(F.col("c_acctbal") > 0).alias("positive"),
    )


@entry("op_group_topk", "SELECT o_custkey, o_orderkey FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey) AS r FROM orders) WHERE r <= 2")
def _(s, d):
    return R.top_of_groups(A.read(s, d, "orders"), ["o_custkey"], 2, F.desc("o_totalprice"), "o_orderkey").select("o_custkey", "o_orderkey")


@entry("op_windows", "SELECT o_orderkey, CAST(rank() OVER w AS BIGINT) AS r, CAST(dense_rank() OVER w AS BIGINT) AS d, CAST(ntile(3) OVER u AS BIGINT) AS t, coalesce(lag(o_orderkey) OVER u, -1) AS before, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderkey ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 2) AS moving FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderstatus), u AS (PARTITION BY o_custkey ORDER BY o_orderkey)")
def _(s, d):
    w, u = W.partitionBy("o_custkey").orderBy("o_orderstatus"), W.partitionBy("o_custkey").orderBy("o_orderkey")
    return A.read(s, d, "orders").select(
        "o_orderkey", F.rank().over(w).cast("long").alias("r"), F.dense_rank().over(w).cast("long").alias("d"), F.ntile(3).over(u).cast("long").alias("t"),
        F.lag("o_orderkey", 1, -1).over(u).alias("before"), F.round(F.sum("o_totalprice").over(u.rowsBetween(-2, 0)), 2).alias("moving"),
    )


@entry("op_islands", "WITH a AS (SELECT *, CASE WHEN lag(event_type) OVER w = event_type THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), b AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS island FROM a) SELECT user_id, CAST(island AS BIGINT) AS island, any_value(event_type) AS event_type, CAST(count(*) AS BIGINT) AS n FROM b GROUP BY user_id, island")
def _(s, d):
    """Runs of one event type within a user."""
    rows = R.islands(A.read(s, d, "events"), ["user_id"], ["ts", "event_id"], "event_type")
    return rows.groupBy("user_id", "island").agg(F.first("event_type").alias("event_type"), F.count("*").alias("n"))


# ---- functions

@entry("fn_strings", "SELECT p_partkey, upper(substr(p_name, 1, 3)) AS head, CAST(length(p_name) AS BIGINT) AS n, instr(p_name, 'e') > 0 AS has_e, replace(p_brand, '#', '-') AS brand, regexp_replace(p_type, '[aeiou]', '', 'g') AS dry, concat_ws('/', p_brand, p_type) AS both, translate(p_brand, 'B#', 'b ') AS low FROM part")
def _(s, d):
    return A.read(s, d, "part").select(
        "p_partkey", F.upper(F.substring("p_name", 1, 3)).alias("head"), F.length("p_name").cast("long").alias("n"), (F.instr("p_name", "e") > 0).alias("has_e"),
        F.replace("p_brand", F.lit("#"), F.lit("-")).alias("brand"), F.regexp_replace("p_type", "[aeiou]", "").alias("dry"), F.concat_ws("/", "p_brand", "p_type").alias("both"), F.translate("p_brand", "B#", "b ").alias("low"),
    )


@entry("fn_dates", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS TIMESTAMP) AS month, CAST(year(o_orderdate) AS BIGINT) AS y, CAST(date_diff('day', DATE '1990-01-01', CAST(o_orderdate AS DATE)) AS BIGINT) AS days, CAST(o_orderdate + INTERVAL 36 HOUR AS TIMESTAMP) AS later, CAST(epoch_us(o_orderdate) AS BIGINT) AS micros FROM orders")
def _(s, d):
    return A.read(s, d, "orders").select(
        "o_orderkey", F.date_trunc("month", F.col("o_orderdate").cast("timestamp")).cast("timestamp_ntz").alias("month"), F.year("o_orderdate").cast("long").alias("y"),
        F.datediff(F.to_date("o_orderdate"), F.lit("1990-01-01").cast("date")).cast("long").alias("days"), F.expr("o_orderdate + INTERVAL '36' HOUR").alias("later"), F.unix_micros(F.col("o_orderdate").cast("timestamp")).alias("micros"),
    )


@entry("fn_math", "SELECT c_custkey, round(abs(c_acctbal), 1) AS a, CAST(floor(c_acctbal) AS BIGINT) AS f, round(ln(greatest(c_acctbal, 1)), 6) AS l, round(pow(c_acctbal, 2), 2) AS p, CAST(((c_custkey % 7) + 7) % 7 AS BIGINT) AS m, CAST(c_custkey & 12 AS BIGINT) AS b, CAST(c_custkey << 3 AS BIGINT) AS s FROM customer")
def _(s, d):
    x = F.col("c_acctbal")
    return A.read(s, d, "customer").select(
        "c_custkey", F.round(F.abs(x), 1).alias("a"), F.floor(x).cast("long").alias("f"), F.round(F.log(F.greatest(x, F.lit(1.0))), 6).alias("l"), F.round(F.pow(x, F.lit(2.0)), 2).alias("p"),
        F.pmod("c_custkey", F.lit(7)).cast("long").alias("m"), F.col("c_custkey").bitwiseAND(F.lit(12)).alias("b"), F.shiftleft("c_custkey", 3).alias("s"),
    )


@entry("fn_arrays_json", "WITH p AS (SELECT p_partkey, string_split(p_name, ' ') AS w FROM part), e AS (SELECT event_id, CAST(json_extract(props, '$.k') AS BIGINT) AS k FROM events) SELECT 'part' AS kind, p_partkey AS id, array_to_string(list_sort(list_transform(w, lambda x: upper(x))), ',') AS v FROM p UNION ALL SELECT 'event', event_id, CAST(k AS VARCHAR) FROM e")
def _(s, d):
    words = A.read(s, d, "part").select(F.lit("part").alias("kind"), F.col("p_partkey").alias("id"), F.array_join(F.sort_array(F.transform(F.split("p_name", " "), F.upper)), ",").alias("v"))
    events = A.read(s, d, "events").select(F.lit("event").alias("kind"), F.col("event_id").alias("id"), F.from_json("props", "k long")["k"].cast("string").alias("v"))
    return words.unionByName(events)


@entry("fn_cosine", "SELECT a.vec_id AS a, b.vec_id AS b, round(list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]), 9) AS near FROM embeddings a JOIN embeddings b ON b.vec_id = a.vec_id + 1")
def _(s, d):
    e = A.read(s, d, "embeddings")
    nxt = e.select((F.col("vec_id") - 1).alias("a"), F.col("vec_id").alias("b"), F.col("embedding").alias("other"))
    return e.select(F.col("vec_id").alias("a"), "embedding").join(nxt, "a").select("a", "b", F.round(cosine("embedding", "other"), 9).alias("near"))


@entry("fn_path_matches", "SELECT CAST(3 AS BIGINT) AS depth, false AS matches, (SELECT count(*) FROM orders) AS n UNION ALL SELECT 0, false, (SELECT count(*) FROM region) UNION ALL SELECT 1, false, (SELECT count(*) FROM nation) UNION ALL SELECT 2, false, (SELECT count(*) FROM customer) UNION ALL SELECT 4, true, (SELECT count(*) FROM lineitem)")
def _(s, d):
    """The features on the way from the root to each node, run through an automaton."""
    features = F.slice(F.array(*[F.lit(f) for f in ("has_nation", "has_customer", "placed", "has_line")]), F.lit(1), F.size("anc"))
    rows = db(s, d, A.geo_order_tree).ancestors.select(F.size("anc").cast("long").alias("depth"), path_matches(features, "has_nation._*.has_line").alias("matches"))
    return rows.groupBy("depth", "matches").agg(F.count("*").alias("n"))


@entry("fn_log_sum_exp", "SELECT c_nationkey, round(ln(sum(exp(c_acctbal / 1000))), 6) AS total FROM customer GROUP BY c_nationkey")
def _(s, d):
    rows = A.read(s, d, "customer").withColumn("x", F.col("c_acctbal") / 1000)
    return rows.groupBy("c_nationkey").agg(log_sum_exp("x").alias("total")).select("c_nationkey", F.round("total", 6).alias("total"))


@entry("fn_document_nodes", "WITH l AS (SELECT doc_id, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS pre FROM documents WHERE doc_id % 10 = 3) SELECT doc_id, CAST(pre AS BIGINT) AS pre, line FROM l")
def _(s, d):
    """A table function that makes a tree of a text, joined laterally."""
    docs = A.read(s, d, "documents").where("doc_id % 10 = 3")
    out = docs.lateralJoin(DocumentNodes(F.col("text").outer()))
    return out.where("pre > 0").select("doc_id", F.col("pre").cast("long").alias("pre"), "line")


# ---- sources, sinks and SQL

@entry("io_formats", "SELECT f AS format, CAST(count(*) AS BIGINT) AS n, CAST(sum(n_nationkey) AS BIGINT) AS total FROM nation, (VALUES ('csv'), ('json'), ('orc'), ('parquet')) AS t(f) GROUP BY f")
def _(s, d):
    where, rows, out = fresh_folder(s, "formats"), A.read(s, d, "nation"), []
    for kind in ("csv", "json", "orc", "parquet"):
        rows.write.format(kind).save(f"{where}/{kind}")
        back = s.read.schema(rows.schema).format(kind).load(f"{where}/{kind}")
        out.append(back.agg(F.count("*").alias("n"), F.sum("n_nationkey").cast("long").alias("total")).select(F.lit(kind).alias("format"), "n", "total"))
    return A.union(*out)


@entry("sql_surface", ANS + "SELECT CAST(x AS BIGINT) AS node_id, any_value(s_name) AS caption, CAST(count(DISTINCT y) AS BIGINT) AS parts FROM ans JOIN supplier ON s_suppkey = x GROUP BY x")
def _(s, d):
    """The graph as views, asked in SQL."""
    R.register_views(graph(s, d), "ag")
    rows = s.sql("SELECT l.src AS node_id, n.text AS caption, count(*) AS parts FROM ag_links l JOIN ag_nodes n ON n.node_id = l.src WHERE l.src_var = 'x' AND l.dst_var = 'y' GROUP BY l.src, n.text")
    return rows.select(local("node_id"), "caption", "parts")


# ---- streams

@entry("stream_tumbling", "SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY 1, 2")
def _(s, d):
    return replay.daily_counts(s, d)


@entry("stream_sliding", "WITH w AS (SELECT event_type, unnest([time_bucket(INTERVAL 12 HOUR, ts), time_bucket(INTERVAL 12 HOUR, ts) - INTERVAL 12 HOUR]) AS day FROM events) SELECT CAST(day AS TIMESTAMP) AS day, event_type, CAST(count(*) AS BIGINT) AS n FROM w GROUP BY 1, 2")
def _(s, d):
    return replay.sliding_counts(s, d)


@entry("stream_late", "WITH c AS (SELECT date_trunc('day', make_timestamp(CAST(floor(avg(epoch_us(ts))) AS BIGINT))) AS cut FROM events) SELECT CAST(date_trunc('day', ts) AS TIMESTAMP) AS day, event_type, CAST(count(*) AS BIGINT) AS n FROM events, c WHERE ts >= cut GROUP BY 1, 2")
def _(s, d):
    return replay.late_rows(s, d)


@entry("stream_sessions", "WITH a AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 6 HOUR THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), b AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM a) SELECT CAST(min(ts) AS TIMESTAMP) AS start, CAST(max(ts) + INTERVAL 6 HOUR AS TIMESTAMP) AS \"end\", user_id, CAST(count(*) AS BIGINT) AS n FROM b GROUP BY user_id, k")
def _(s, d):
    return replay.session_counts(s, d)


@entry("stream_dedupe", "SELECT event_type, CAST(count(*) AS BIGINT) AS n FROM events GROUP BY event_type")
def _(s, d):
    return replay.deduplicated(s, d)


@entry("stream_join", "SELECT v.event_id AS src, c.event_id AS dst FROM events v JOIN events c ON v.user_id = c.user_id AND v.event_type = 'view' AND c.event_type = 'click' AND c.ts > v.ts AND c.ts <= v.ts + INTERVAL 1 HOUR")
def _(s, d):
    return replay.views_to_clicks(s, d)


@entry("stream_funnel", f"WITH {wl.BY_NAME['ag_seq_funnel'].answers} SELECT DISTINCT CAST(z AS BIGINT) AS node_id FROM ans")
def _(s, d):
    return replay.funnel_ends(s, d)


@entry("stream_upkeep", wl.BY_NAME["ag_seq_funnel"].candidates_sql())
def _(s, d):
    return replay.kept_up(s, d).select("var", local("node_id"))
