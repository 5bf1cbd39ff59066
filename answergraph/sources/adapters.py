"""Graph databases over the given tables.  Node ids hold the kind in their top bits and a natural number below."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..model import GraphDB, node_key, packed

# Kinds of nodes: fixed numbers, part of every id.
REGION, NATION, CUSTOMER, ORDER, LINE, SUPPLIER, PART, NAME, EVENT, TURN, STEP, DOCUMENT, DOC_LINE, PAGE, ELEMENT, VECTOR, ROOT = range(17)
#: Event types in the order in which they are numbered; others share the last number.
EVENT_TYPES = ("view", "click", "purchase", "error", "signup")


def read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _nodes(df: DataFrame, kind: int, number: str, text: Column | None = None, num: Column | None = None) -> DataFrame:
    return df.select(
        node_key(kind, F.col(number)).alias("node_id"), (F.lit(None) if text is None else text).cast("string").alias("text"),
        (F.lit(None) if num is None else num).cast("double").alias("num"),
    )


def _edges(df: DataFrame, a: int, x: str, b: int, y: str, feature: str) -> DataFrame:
    return df.select(node_key(a, F.col(x)).alias("src"), node_key(b, F.col(y)).alias("dst"), F.lit(feature).alias("feature"), F.lit(0).alias("ord"))


def _labels(df: DataFrame, kind: int, number: str, *labels: Column) -> DataFrame:
    each = F.explode(F.array(*labels)) if len(labels) > 1 else labels[0]
    return df.select(node_key(kind, F.col(number)).alias("node_id"), each.alias("label")).where("label is not null")


def union(*frames: DataFrame) -> DataFrame:
    out = frames[0]
    for f in frames[1:]:
        out = out.unionByName(f)
    return out


def lines(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Line items with a number of their own: order and line number are no key, so repeats are numbered."""
    df = read(spark, sf_dir, "lineitem")
    # a window over one order's lines: small groups, whatever the number of orders
    order = W.partitionBy("l_orderkey", "l_linenumber").orderBy("l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_shipdate")
    first = packed(F.col("l_orderkey"), F.col("l_linenumber"), 16, "a line number")
    return df.withColumn("line", packed(first, F.row_number().over(order) - 1, 1024, "a repeat of a line"))


def geo_order_tree(spark: SparkSession, sf_dir: str) -> GraphDB:
    """region -> nation -> customer -> order -> line: a tree whose levels are known, so ancestors need no iteration."""
    region, nation = read(spark, sf_dir, "region"), read(spark, sf_dir, "nation")
    customer, orders, line = read(spark, sf_dir, "customer"), read(spark, sf_dir, "orders"), lines(spark, sf_dir)
    nodes = union(
        _nodes(region, REGION, "r_regionkey", F.col("r_name"), F.expr("r_regionkey div 2")), _nodes(nation, NATION, "n_nationkey", F.col("n_name")),
        _nodes(customer, CUSTOMER, "c_custkey", F.col("c_name"), F.col("c_acctbal")), _nodes(orders, ORDER, "o_orderkey", None, F.col("o_totalprice")),
        _nodes(line, LINE, "line", None, F.col("l_quantity")),
    )
    edges = union(
        _edges(nation, REGION, "n_regionkey", NATION, "n_nationkey", "has_nation"), _edges(customer, NATION, "c_nationkey", CUSTOMER, "c_custkey", "has_customer"),
        _edges(orders, CUSTOMER, "o_custkey", ORDER, "o_orderkey", "placed"), _edges(line, ORDER, "l_orderkey", LINE, "line", "has_line"),
    )
    labels = union(
        _labels(region, REGION, "r_regionkey", F.lit("type:region")), _labels(nation, NATION, "n_nationkey", F.lit("type:nation")),
        _labels(customer, CUSTOMER, "c_custkey", F.lit("type:customer"), F.concat(F.lit("segment="), "c_mktsegment")),
        _labels(orders, ORDER, "o_orderkey", F.lit("type:order"), F.concat(F.lit("status="), "o_orderstatus"), F.concat(F.lit("priority="), F.substring("o_orderpriority", 1, 1))),
        _labels(line, LINE, "line", F.lit("type:line"), F.concat(F.lit("flag="), "l_returnflag")),
    )
    path = customer.join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select(
        "c_custkey", F.array(node_key(REGION, F.col("n_regionkey")), node_key(NATION, F.col("n_nationkey"))).alias("up")
    )
    of_order = orders.join(path, F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", F.concat("up", F.array(node_key(CUSTOMER, F.col("o_custkey")))).alias("up"))
    none = F.array().cast("array<bigint>")
    ancestors = union(
        region.select(node_key(REGION, F.col("r_regionkey")).alias("node_id"), none.alias("anc")),
        nation.select(node_key(NATION, F.col("n_nationkey")).alias("node_id"), F.array(node_key(REGION, F.col("n_regionkey"))).alias("anc")),
        path.select(node_key(CUSTOMER, F.col("c_custkey")).alias("node_id"), F.col("up").alias("anc")),
        of_order.select(node_key(ORDER, F.col("o_orderkey")).alias("node_id"), F.col("up").alias("anc")),
        line.join(of_order, F.col("l_orderkey") == F.col("o_orderkey")).select(
            node_key(LINE, F.col("line")).alias("node_id"), F.concat("up", F.array(node_key(ORDER, F.col("l_orderkey")))).alias("anc")
        ),
    )
    return GraphDB(nodes, edges, labels, "T", ancestors=ancestors)


def supply_dag(spark: SparkSession, sf_dir: str) -> GraphDB:
    """supplier -> part, supplier -> nation, part -> its name; parts are shared by suppliers."""
    supplier, nation, part = read(spark, sf_dir, "supplier"), read(spark, sf_dir, "nation"), read(spark, sf_dir, "part")
    supplied = read(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey").distinct()
    nodes = union(
        _nodes(supplier, SUPPLIER, "s_suppkey", F.col("s_name"), F.col("s_acctbal")), _nodes(nation, NATION, "n_nationkey", F.col("n_name"), F.col("n_regionkey")),
        _nodes(part, PART, "p_partkey", F.col("p_name"), F.col("p_retailprice")), _nodes(part, NAME, "p_partkey", F.col("p_name")),
    )
    edges = union(
        _edges(supplied, SUPPLIER, "l_suppkey", PART, "l_partkey", "supplies"), _edges(supplier, SUPPLIER, "s_suppkey", NATION, "s_nationkey", "located"),
        _edges(part, PART, "p_partkey", NAME, "p_partkey", "name"),
    )
    words = part.select("p_partkey", F.explode(F.array_distinct(F.split("p_name", " "))).alias("word"))
    labels = union(
        _labels(supplier, SUPPLIER, "s_suppkey", F.lit("type:supplier")),
        _labels(nation, NATION, "n_nationkey", F.lit("type:nation"), F.concat(F.lit("region="), F.col("n_regionkey").cast("string"))),
        _labels(part, PART, "p_partkey", F.lit("type:part"), F.concat(F.lit("brand="), "p_brand")), _labels(part, NAME, "p_partkey", F.lit("type:name")),
        _labels(words, NAME, "p_partkey", F.concat(F.lit("word:"), "word")),
    )
    return GraphDB(nodes, edges, labels, "D")


def trade_dag(spark: SparkSession, sf_dir: str) -> GraphDB:
    """nation -> customer -> order -> line and nation -> supplier -> line, line -> part: a diamond."""
    nation, customer, orders = (read(spark, sf_dir, t) for t in ("nation", "customer", "orders"))
    supplier, part, line = read(spark, sf_dir, "supplier"), read(spark, sf_dir, "part"), lines(spark, sf_dir)
    nodes = union(
        _nodes(nation, NATION, "n_nationkey"), _nodes(customer, CUSTOMER, "c_custkey"), _nodes(orders, ORDER, "o_orderkey"),
        _nodes(supplier, SUPPLIER, "s_suppkey"), _nodes(part, PART, "p_partkey"), _nodes(line, LINE, "line"),
    )
    edges = union(
        _edges(customer, NATION, "c_nationkey", CUSTOMER, "c_custkey", "has_customer"), _edges(supplier, NATION, "s_nationkey", SUPPLIER, "s_suppkey", "has_supplier"),
        _edges(orders, CUSTOMER, "o_custkey", ORDER, "o_orderkey", "placed"), _edges(line, ORDER, "l_orderkey", LINE, "line", "has_line"),
        _edges(line, SUPPLIER, "l_suppkey", LINE, "line", "ships"), _edges(line, LINE, "line", PART, "l_partkey", "of_part"),
    )
    labels = union(
        _labels(nation, NATION, "n_nationkey", F.lit("type:nation")), _labels(customer, CUSTOMER, "c_custkey", F.lit("type:customer")),
        _labels(orders, ORDER, "o_orderkey", F.lit("type:order")), _labels(supplier, SUPPLIER, "s_suppkey", F.lit("type:supplier")),
        _labels(part, PART, "p_partkey", F.lit("type:part")), _labels(line, LINE, "line", F.lit("type:line"), F.concat(F.lit("flag="), "l_returnflag")),
    )
    return GraphDB(nodes, edges, labels, "D")


def _sequence(rows: DataFrame, kind: int, seq: str, order: list[str], labels: DataFrame) -> GraphDB:
    """Rows with `number` as sequences by `seq`; one sequence is one window group."""
    w = W.partitionBy(seq).orderBy(*order)
    placed = rows.withColumns({"pos": F.row_number().over(w).cast("long"), "before": F.lag("number").over(w)})
    edges = placed.where("before is not null").select(node_key(kind, F.col("before")).alias("src"), node_key(kind, F.col("number")).alias("dst"), F.lit("next").alias("feature"), F.lit(0).alias("ord"))
    positions = placed.select(node_key(kind, F.col("number")).alias("node_id"), F.col(seq).cast("string").alias("seq_id"), "pos")
    return GraphDB(_nodes(rows, kind, "number", F.col("text"), F.col("num")), edges, labels, "S", positions=positions, only_feature="next")


def events_as_sequences(events: DataFrame) -> GraphDB:
    rows = events.select("user_id", "ts", F.col("event_id").alias("number"), "event_type", F.col("event_type").alias("text"), F.col("value").alias("num"))
    return _sequence(rows, EVENT, "user_id", ["ts", "number"], _labels(rows, EVENT, "number", F.col("event_type")))


def event_sequences(spark: SparkSession, sf_dir: str) -> GraphDB:
    return events_as_sequences(read(spark, sf_dir, "events"))


def session_sequences(spark: SparkSession, sf_dir: str, gap: str = "6 hours") -> GraphDB:
    """Events cut where a user pauses for longer than the gap."""
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    rows = read(spark, sf_dir, "events").withColumn("new", F.coalesce(F.expr(f"ts > lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + interval {gap}"), F.lit(True)))
    rows = rows.withColumn("session", F.concat_ws("/", "user_id", F.sum(F.col("new").cast("int")).over(w)))
    rows = rows.select("session", "ts", F.col("event_id").alias("number"), "event_type", F.col("event_type").alias("text"), F.col("value").alias("num"))
    return _sequence(rows, EVENT, "session", ["ts", "number"], _labels(rows, EVENT, "number", F.col("event_type")))


def conversation_sequences(spark: SparkSession, sf_dir: str) -> GraphDB:
    rows = read(spark, sf_dir, "conversations").select("conv_id", "turn", packed(F.col("conv_id"), F.col("turn"), 1024, "a turn").alias("number"), "role", "text", F.lit(None).alias("num"))
    words = rows.select("number", F.explode(F.array_distinct(F.split(F.lower("text"), r"[^\p{L}\p{N}]+"))).alias("word")).where("word <> ''")
    labels = union(_labels(rows, TURN, "number", F.concat(F.lit("role:"), "role")), _labels(words, TURN, "number", F.concat(F.lit("word:"), "word")))
    return _sequence(rows, TURN, "conv_id", ["turn"], labels)


def transition_graph(spark: SparkSession, sf_dir: str) -> GraphDB:
    """(user, event type) with an edge where one type directly follows another: cyclic."""
    code = F.coalesce(F.array_position(F.array(*[F.lit(t) for t in EVENT_TYPES]), F.col("event_type")), F.lit(len(EVENT_TYPES) + 1))
    w = W.partitionBy("user_id").orderBy("ts", "event_id")
    rows = read(spark, sf_dir, "events").select("user_id", "ts", "event_id", "event_type", packed(F.col("user_id"), code, 8, "an event type").alias("number")).withColumn("before", F.lag("number").over(w))
    nodes = rows.select("number", "event_type").distinct()
    edges = rows.where("before is not null").select("before", "number").distinct()
    return GraphDB(_nodes(nodes, STEP, "number", F.col("event_type")), _edges(edges, STEP, "before", STEP, "number", "then"), _labels(nodes, STEP, "number", F.col("event_type")), "G")


#: Words of a passage that find it, and passages without so many inner words that are looked up in every text.
ANCHOR, SHORT_PASSAGES = 5, 1000


def holders(docs: DataFrame, passages: DataFrame) -> DataFrame:
    """doc_id, item_id of the texts that hold a passage (as a substring; empty passages are left out).

    Wherever a passage begins and ends, its inner words are whole words of the text.  Up to ANCHOR of them, as a hash, are
    met with the word windows of that length of all texts, an equi-join, and the passage is then looked for in full.
    Passages of one or two words have no inner word: these, few, are looked for in each text.
    """
    own = passages.where("length(text) > 0").select("item_id", F.col("text").alias("passage"))
    own = own.withColumn("words", F.expr("filter(split(passage, '[ \\t-\\r]+'), (w, i) -> i > 0)")).withColumn("k", F.least(F.size("words") - 1, F.lit(ANCHOR)))
    sizes = sorted(r.k for r in own.select("k").distinct().collect())  # at most ANCHOR + 2 numbers
    text = docs.where("text is not null").select("doc_id", F.split("text", "[ \t-\r]+").alias("words"))
    found = []
    for k in sizes:
        some = own.where(F.col("k") == k)
        if k > 0:
            windows = F.expr(f"transform(sequence(0, greatest(size(words) - {k}, 0)), i -> xxhash64(slice(words, i + 1, {k})))")
            anchors = some.select("item_id", "passage", F.xxhash64(F.expr(f"slice(words, 1, {k})")).alias("anchor"))
            met = text.select("doc_id", F.explode(F.array_distinct(windows)).alias("anchor")).join(anchors, "anchor").select("doc_id", "item_id", "passage")
            found.append(met.join(docs.select("doc_id", "text"), "doc_id").where(F.contains("text", "passage")).select("doc_id", "item_id"))
        else:
            if (n := some.count()) > SHORT_PASSAGES:
                raise ValueError(f"{n} passages of one or two words")
            found.append(docs.select("doc_id", "text").join(F.broadcast(some.select("item_id", "passage")), F.contains("text", "passage")).select("doc_id", "item_id"))
    out = found[0] if found else docs.select("doc_id").limit(0).join(passages.select("item_id").limit(0), F.lit(True))
    for df in found[1:]:
        out = out.unionByName(df)
    return out.distinct()


def document_trees(spark: SparkSession, sf_dir: str) -> GraphDB:
    """document -> line, lines in order; words, language, quality and held benchmark passages are labels."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "lang", "source", "text")
    line = docs.select("doc_id", F.posexplode(F.split("text", "\n")).alias("at", "line")).withColumn("number", packed(F.col("doc_id"), F.col("at"), 1 << 20, "a line of a document"))
    words = line.select("number", F.explode(F.array_distinct(F.split(F.lower("line"), r"[^\p{L}\p{N}]+"))).alias("word")).where("word <> ''")
    marks = read(spark, sf_dir, "labels").select("doc_id", "quality", "toxic")
    held = holders(docs, read(spark, sf_dir, "benchmark"))
    labels = union(
        _labels(docs, DOCUMENT, "doc_id", F.lit("type:document"), F.concat(F.lit("lang="), "lang"), F.concat(F.lit("source="), "source")), _labels(line, DOC_LINE, "number", F.lit("type:line")),
        _labels(words, DOC_LINE, "number", F.concat(F.lit("word:"), "word")),
        _labels(marks.join(docs.select("doc_id"), "doc_id"), DOCUMENT, "doc_id", F.concat(F.lit("quality="), F.col("quality").cast("string")), F.concat(F.lit("toxic="), F.col("toxic").cast("string"))),
        _labels(held, DOCUMENT, "doc_id", F.concat(F.lit("bench:"), F.col("item_id").cast("string")), F.lit("bench:any")),
    ).distinct()
    edges = line.select(node_key(DOCUMENT, F.col("doc_id")).alias("src"), node_key(DOC_LINE, F.col("number")).alias("dst"), F.lit("line").alias("feature"), F.col("at").alias("ord"))
    ancestors = docs.select(node_key(DOCUMENT, F.col("doc_id")).alias("node_id"), F.array().cast("array<bigint>").alias("anc")).unionByName(
        line.select(node_key(DOC_LINE, F.col("number")).alias("node_id"), F.array(node_key(DOCUMENT, F.col("doc_id"))).alias("anc"))
    )
    at = F.col("at").cast("long") + 1
    intervals = docs.select(node_key(DOCUMENT, F.col("doc_id")).alias("node_id"), F.col("doc_id").alias("tree_id"), F.lit(0).cast("long").alias("pre"), F.size(F.split("text", "\n")).cast("long").alias("last_pre")).unionByName(
        line.select(node_key(DOC_LINE, F.col("number")).alias("node_id"), F.col("doc_id").alias("tree_id"), at.alias("pre"), at.alias("last_pre"))
    )
    nodes = union(_nodes(docs, DOCUMENT, "doc_id", F.col("source")), _nodes(line, DOC_LINE, "number", F.col("line")))
    return GraphDB(nodes, edges, labels, "T", ancestors=ancestors, intervals=intervals)


def page_trees(spark: SparkSession, sf_dir: str) -> GraphDB:
    """HTML elements as ordered trees: the parser numbers them, feature and label are the tag."""
    from ..functions.html import html_nodes

    pages = read(spark, sf_dir, "pages").select("page_id", "html")
    rows = pages.select("page_id", F.explode(html_nodes("html")).alias("e")).select("page_id", "e.*").withColumn("number", packed(F.col("page_id"), F.col("pre"), 1 << 24, "an element of a page"))
    key = node_key(ELEMENT, F.col("number"))
    up = node_key(ELEMENT, F.col("page_id") * (1 << 24) + F.col("parent"))
    edges = rows.where("parent is not null").select(up.alias("src"), key.alias("dst"), F.col("tag").alias("feature"), F.col("ord"))
    anc = F.expr(f"transform(anc, p -> {ELEMENT << 58}L + page_id * {1 << 24} + p)")
    labels = rows.select(key.alias("node_id"), F.explode(F.concat(F.array(F.concat(F.lit("tag:"), "tag")), F.transform("words", lambda w: F.concat(F.lit("word:"), w)))).alias("label")).distinct()
    return GraphDB(
        rows.select(key.alias("node_id"), F.col("own_text").alias("text"), F.lit(None).cast("double").alias("num")), edges, labels, "T",
        ancestors=rows.select(key.alias("node_id"), anc.alias("anc")),
        intervals=rows.select(key.alias("node_id"), F.col("page_id").alias("tree_id"), F.col("pre").cast("long").alias("pre"), F.col("last_pre").cast("long").alias("last_pre")),
    )


def page_link_dag(spark: SparkSession, sf_dir: str) -> GraphDB:
    """page -> target of a link; the targets are site-relative and shared by pages."""
    links = read(spark, sf_dir, "pages").select("page_id", "url", F.explode(F.array_distinct(F.expr(r"""regexp_extract_all(html, '<a href="([^"]*)"', 1)"""))).alias("href"))
    targets = links.select("href").distinct().withColumn("number", F.xxhash64("href").bitwiseAND(F.lit((1 << 58) - 1)))
    if not targets.groupBy("number").count().where("count > 1").isEmpty():
        raise ValueError("two link targets have one hash")
    pages = read(spark, sf_dir, "pages").select("page_id", "url")
    nodes = union(_nodes(pages, PAGE, "page_id", F.col("url")), _nodes(targets, NAME, "number", F.col("href")))
    edges = links.withColumn("number", F.xxhash64("href").bitwiseAND(F.lit((1 << 58) - 1)))
    return GraphDB(nodes, _edges(edges, PAGE, "page_id", NAME, "number", "links"), union(_labels(pages, PAGE, "page_id", F.lit("type:page")), _labels(targets, NAME, "number", F.lit("type:target"))), "D")


def neighbour_graph(spark: SparkSession, sf_dir: str, k: int = 3, block: int = 512) -> GraphDB:
    """The k nearest vectors by cosine within a label, in blocks of bounded size."""
    from ..functions.vectors import nearest_within

    rows = read(spark, sf_dir, "embeddings").select("vec_id", "embedding", F.col("label").cast("string").alias("label"))
    edges = nearest_within(rows, k, block)
    labels = _labels(rows, VECTOR, "vec_id", F.concat(F.lit("class:"), "label"))
    return GraphDB(_nodes(rows, VECTOR, "vec_id", F.col("label")), _edges(edges, VECTOR, "vec_id", VECTOR, "other", "near"), labels, "G")


def valued_root(spark: SparkSession, sf_dir: str) -> GraphDB:
    """A root over the regions, which carry values of which some are equal (0, 0, 1, 1, 2)."""
    region = read(spark, sf_dir, "region").withColumn("top", F.lit(0))
    root = region.select("top").distinct()
    nodes = union(_nodes(root, ROOT, "top"), _nodes(region, REGION, "r_regionkey", F.col("r_name"), F.expr("r_regionkey div 2")))
    labels = union(_labels(root, ROOT, "top", F.lit("type:root")), _labels(region, REGION, "r_regionkey", F.lit("type:region")))
    ancestors = union(
        root.select(node_key(ROOT, F.col("top")).alias("node_id"), F.array().cast("array<bigint>").alias("anc")),
        region.select(node_key(REGION, F.col("r_regionkey")).alias("node_id"), F.array(node_key(ROOT, F.col("top"))).alias("anc")),
    )
    return GraphDB(nodes, _edges(region, ROOT, "top", REGION, "r_regionkey", "has_region"), labels, "T", ancestors=ancestors)


def blow_up(spark: SparkSession, titles: int, projects: int, managers: int) -> GraphDB:
    """Projects that share one article, whose titles lie two steps below it; each project has managers of its own.  The
    motivating query has titles * projects * managers answers on it, but its graph grows by their sums."""
    p, t = spark.range(projects).withColumnRenamed("id", "p"), spark.range(titles).withColumnRenamed("id", "t")
    m = spark.range(projects * managers).select(F.col("id").alias("m"), F.expr(f"id div {max(managers, 1)}").alias("p"))
    one = spark.range(1).select(F.col("id").alias("a"))
    nodes = union(_nodes(p, SUPPLIER, "p"), _nodes(one, PART, "a"), _nodes(one, ELEMENT, "a"), _nodes(t, NAME, "t"), _nodes(m, NATION, "m"))
    edges = union(
        _edges(p.withColumn("a", F.lit(0)), SUPPLIER, "p", PART, "a", "member"), _edges(one, PART, "a", ELEMENT, "a", "front"),
        _edges(t.withColumn("a", F.lit(0)), ELEMENT, "a", NAME, "t", "title"), _edges(m, SUPPLIER, "p", NATION, "m", "manager"),
    )
    labels = union(
        _labels(p, SUPPLIER, "p", F.lit("project")), _labels(one, PART, "a", F.lit("article")), _labels(t, NAME, "t", F.lit("title"), F.lit("word:XML")),
        _labels(m, NATION, "m", F.lit("manager")),
    )
    return GraphDB(nodes, edges, labels, "D", depth=3)


def rows_of(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    """A few literal rows as a local relation: no job, no Python worker, and a size that the optimizer knows."""
    fields = [f.split(" ") for f in schema.split(", ")]
    quoted = lambda x: "NULL" if x is None else "'" + x.replace("\\", "\\\\").replace("'", "\\'") + "'" if isinstance(x, str) else str(x)
    if not rows:
        return spark.sql("SELECT " + ", ".join(f"CAST(NULL AS {t}) AS {n}" for n, t in fields) + " WHERE false")
    values = ", ".join("(" + ", ".join(f"CAST({quoted(x)} AS {t})" for x, (_, t) in zip(row, fields)) + ")" for row in rows)
    return spark.sql(f"SELECT * FROM VALUES {values} AS t({', '.join(n for n, _ in fields)})")


def literal_db(spark: SparkSession, edges: list[tuple], labels: list[tuple[int, str]], nodes: list[int] | None = None, kind: str | None = None, values: dict[int, float] | None = None) -> GraphDB:
    """A tiny database from Python rows: edges (src, dst[, feature]), labels (node, label)."""
    ids = sorted(set(nodes or ()) | {n for e in edges for n in e[:2]} | {n for n, _ in labels})
    frame = rows_of(spark, [(n, None, None if n not in (values or {}) else float(values[n])) for n in ids], "node_id long, text string, num double")
    es = rows_of(spark, [(e[0], e[1], e[2] if len(e) > 2 else "e", i) for i, e in enumerate(edges)], "src long, dst long, feature string, ord int")
    db = GraphDB.from_frames(frame, es, rows_of(spark, labels, "node_id long, label string"), kind)
    if db.kind == "S":
        features = {e[2] if len(e) > 2 else "e" for e in edges}
        db = replace(db.with_positions(), only_feature=features.pop() if len(features) == 1 else None)
    return db.with_ancestors() if db.kind in "ST" else db
