"""Line deduplication over the whole corpus by a deletion-neighbourhood join; all of it DataFrame functions.

Lines are compared as words.  The edit bound is one word (changed, added or left out) where both lines have at least
`min_words` words and none in shorter ones: a line goes if one within its bound occurs earlier; the earliest stays.
The default, MIN_WORDS, is a bound of a fifth of the line; with 1 the bound is one word in lines of any length.

The neighbourhood is emitted in two steps, so that most lines emit four keys and not one for each word:

1.  Delete a half.  An edit of one word leaves the first or the last half as it was, so each line is filed under
    hashes of its halves for its own length and for the length of a line with one word less.
2.  Only in keys with two or more different lines, delete each single word of the other half.  Equal variants
    (as hashed keys) are within the bound: those that lost the same place differ in that word; a variant that
    equals a shorter line adds that word to it.

Each line of a group is linked to the group's earliest alone, so groups of copies stay linear, and the distance of
every link is verified on the words themselves.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import Scratch, fit_columns, table

#: One word in so many may differ; the parameter `min_words` of the functions below.
MIN_WORDS = 5


def lines_of(docs: DataFrame) -> DataFrame:
    """doc_id, doc_hash, line_no (from 0) and line (white space collapsed, trimmed) of every text; blank lines too."""
    text = F.coalesce("text", F.lit(""))
    # one look at a text finds out whether its white space needs work at all
    plain = F.when(
        text.rlike("[\t\x0b\f\r]|  "), F.regexp_replace(F.regexp_replace(text, "[\t\x0b\f\r]", " "), " +", " ")
    ).otherwise(text)
    rows = docs.select("doc_id", F.xxhash64("text").alias("doc_hash"), plain.alias("plain"))
    rows = rows.select("doc_id", "doc_hash", F.posexplode(F.split("plain", "\n")).alias("line_no", "raw"))
    return rows.select("doc_id", "doc_hash", "line_no", F.trim("raw").alias("line"))


def counted(lines: DataFrame) -> DataFrame:
    blanks = F.octet_length("line") - F.octet_length(F.replace("line", F.lit(" "), F.lit("")))
    return lines.withColumn("n_words", F.when(F.col("line") == "", 0).otherwise(blanks + 1).cast("int"))


def hashed(lines: DataFrame) -> DataFrame:
    return lines.withColumns({"h1": F.xxhash64("line"), "h2": F.hash("line")})


def _order() -> Column:
    return F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "line_no", "doc_hash")


KEPT = {  # SQL for the half that stays of a line taken as one of {n} words
    "head": "substring_index(line, ' ', {n} div 2)",
    "tail": "substring_index(line, ' ', -({n} - {n} div 2))",
}


def with_keys(lines: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """Adds the keys of both halves for the line's own length (`own_head`, `own_tail`) and for one word less."""
    cols = {}
    for side, kept in KEPT.items():
        for name, n, least in (("own", "n_words", min_words), ("less", "(n_words - 1)", min_words + 1)):
            key = f"xxhash64({n}, '{side}', {kept.format(n=n)})"
            cols[f"{name}_{side}"] = F.expr(f"CASE WHEN n_words >= {least} THEN {key} END")
    return lines.withColumns(cols)


def filed(lines: DataFrame) -> DataFrame:
    """A row per line and kept half: h1, h2, key, own (of its own length, not one less), side."""
    entries = [F.struct(F.col(f"{name}_{side}").alias("key"), F.lit(name == "own").alias("own"), F.lit(side).alias("side")) for side in KEPT for name in ("own", "less")]
    return lines.where(F.col("own_head").isNotNull()).select("h1", "h2", F.explode(F.array(*entries)).alias("k")).select("h1", "h2", "k.*").where("key is not null")


def variants(candidates: DataFrame) -> DataFrame:
    """Single-word deletions in the half that the key leaves out: variant, own, h1, h2, first."""
    size = F.expr("CASE WHEN own THEN n_words ELSE n_words - 1 END")
    cut = candidates.withColumn("label", size).withColumn("block", F.expr(
        "CASE WHEN side = 'head' THEN substring_index(line, ' ', -(n_words - label div 2)) "
        "ELSE substring_index(line, ' ', n_words - (label - label div 2)) END"
    ))
    words = cut.select("h1", "h2", "first", "key", "own", "side", F.posexplode(F.split("block", " ")).alias("at", "word"))
    words = words.withColumns({"here": F.xxhash64("word", "at"), "moved": F.xxhash64("word", F.col("at") - 1)})
    line = W.partitionBy("h1", "h2", "key", "own", "side")
    before = line.orderBy("at").rowsBetween(W.unboundedPreceding, -1)
    upto = line.orderBy("at").rowsBetween(W.unboundedPreceding, 0)
    spread = words.withColumns({
        "left": F.coalesce(F.bit_xor("here").over(before), F.lit(0)),
        "right": F.bit_xor("moved").over(line).bitwiseXOR(F.bit_xor("moved").over(upto)),
        "whole": F.bit_xor("here").over(line),
    }).withColumn("rest", F.col("left").bitwiseXOR(F.col("right")))
    changed = spread.where("own").select(F.xxhash64("key", "rest", "at", F.lit("changed")).alias("variant"), F.lit("any").alias("role"), "h1", "h2", "first")
    shorter = spread.where("own AND at = 0").select(F.xxhash64("key", "whole", F.lit("added")).alias("variant"), F.lit("short").alias("role"), "h1", "h2", "first")
    longer = spread.where("NOT own").select(F.xxhash64("key", "rest", F.lit("added")).alias("variant"), F.lit("long").alias("role"), "h1", "h2", "first")
    return changed.unionByName(shorter).unionByName(longer)


def one_word_apart(a: str, b: str) -> str:
    """SQL: two different word arrays are within an edit of one word."""
    def without(long, short):
        differ = f"coalesce(array_position(zip_with({short}, slice({long}, 1, size({short})), (x, y) -> x <> y), true), 0)"
        at = f"CASE WHEN {differ} = 0 THEN size({long}) ELSE {differ} END"
        return f"concat(slice({long}, 1, int({at}) - 1), slice({long}, int({at}) + 1, size({long}))) = {short}"

    same = f"size(filter(zip_with({a}, {b}, (x, y) -> x <> y), d -> d)) <= 1"
    return (
        f"CASE WHEN size({a}) = size({b}) THEN {same} WHEN size({a}) = size({b}) + 1 THEN {without(a, b)} "
        f"WHEN size({b}) = size({a}) + 1 THEN {without(b, a)} ELSE false END"
    )


def line_verdicts(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """doc_id, doc_hash, line_no, n_words, duplicate ('none', 'exact', 'near') and kept for every line of every text.

    Blank lines are kept.  Earlier means by doc_id (null last), then line number; rows that repeat a doc_id and its
    text are one document and get one verdict.  A null text is one blank line.  An empty table gives an empty result.
    """
    scratch = Scratch(docs.sparkSession, "lines")
    full = lines_of(fit_columns(docs, {"doc_id": "long", "text": "string"}))
    keys = [f"{name}_{side}" for side in KEPT for name in ("own", "less")]
    lines = scratch.save(with_keys(hashed(counted(full)), max(1, min_words)).drop("line"), "lines")  # numbers alone: the texts stay where they are
    # each different line once, with its first place; occurrences are combined before the shuffle
    firsts = lines.where("n_words > 0").groupBy("h1", "h2").agg(F.min(_order()).alias("first"), *[F.first(k).alias(k) for k in keys])
    firsts = scratch.save(firsts, "firsts")
    rows = filed(firsts)
    firsts = firsts.drop(*keys)
    crowded = rows.groupBy("key").agg(F.min("h1").alias("low"), F.max("h1").alias("high")).where("low < high").select("key")
    members = scratch.save(rows.join(crowded, "key"), "members")
    scratch.tidy()
    # the text of each line that shares a key, from its first place alone: no line is so common that a task gets it often
    place = [F.coalesce("doc_id", F.lit(0)).alias("p_id"), F.col("doc_id").isNull().alias("p_none"), F.col("doc_hash").alias("p_hash"), F.col("line_no").alias("p_no")]
    wanted = members.select("h1", "h2").distinct().join(firsts, ["h1", "h2"])
    wanted = wanted.select("h1", "h2", "first", F.expr("first.doc_id AS doc_id"), F.expr("first.doc_hash AS doc_hash"), F.expr("first.line_no AS line_no"))
    wanted = wanted.select("h1", "h2", "first", *place)
    texts = full.where("line <> ''").select("line", *place).join(wanted, ["p_id", "p_none", "p_hash", "p_no"])
    texts = scratch.save(counted(texts.select("h1", "h2", "first", "line").dropDuplicates(["h1", "h2"])), "texts")
    scratch.tidy()
    found = scratch.save(variants(members.join(texts, ["h1", "h2"])), "variants")
    scratch.tidy()
    groups = found.groupBy("variant").agg(
        F.count("*").alias("n"), F.min("first").alias("any_first"), F.min(F.when(F.col("role") == "short", F.col("first"))).alias("short_first"),
        F.min(F.when(F.col("role") == "long", F.col("first"))).alias("long_first"),
    ).where("n > 1")
    other = F.when(F.col("role") == "any", F.col("any_first")).when(F.col("role") == "short", F.col("long_first")).otherwise(F.col("short_first"))
    links = found.join(groups, "variant").withColumn("earlier", other).where("earlier < first").groupBy("h1", "h2").agg(F.min("earlier").alias("earlier"))
    sides = texts.select("h1", "h2", F.split("line", " ").alias("words"))
    earlier = texts.select(F.col("first").alias("earlier"), F.split("line", " ").alias("other_words"))
    near = links.join(sides, ["h1", "h2"]).join(earlier, "earlier").where(F.expr(one_word_apart("words", "other_words"))).select("h1", "h2", F.lit(True).alias("near"))
    fate = scratch.save(firsts.join(near, ["h1", "h2"], "left"), "fates")
    judged = lines.select("doc_id", "doc_hash", "line_no", "n_words", "h1", "h2").join(fate, ["h1", "h2"], "left")
    duplicate = F.when(F.col("n_words") == 0, "none").when(_order() != F.col("first"), "exact").when(F.coalesce("near", F.lit(False)), "near").otherwise("none")
    return judged.withColumn("duplicate", duplicate).select(
        "doc_id", "doc_hash", "line_no", "n_words", "duplicate", (F.col("duplicate") == "none").alias("kept")
    ).distinct()  # after the join, which can then split a line that is everywhere


def drop_repeated_lines(docs: DataFrame, min_words: int = MIN_WORDS) -> DataFrame:
    """The documents without their repeated lines: `text` and `n_chars` (if there) change, all other columns stay."""
    flags = line_verdicts(docs, min_words).groupBy("doc_id", "doc_hash").agg(F.sort_array(F.collect_list(F.struct("line_no", "kept"))).alias("flags"))
    flags = flags.where(F.exists("flags", lambda x: ~x["kept"])).select(F.col("doc_id").alias("_id"), F.col("doc_hash").alias("_hash"), "flags")
    packed = docs.select(F.struct("*").alias("row"))
    joined = packed.join(flags, F.col("row.doc_id").eqNullSafe(F.col("_id")) & (F.xxhash64("row.text") == F.col("_hash")), "left")
    text = F.when(F.col("flags").isNull(), F.col("row.text")).otherwise(
        F.expr("array_join(filter(split(row.text, '\\n'), (x, i) -> flags[i].kept), '\\n')")
    )
    new = {"text": text} | ({"n_chars": F.length(text).cast("long")} if "n_chars" in docs.columns else {})
    return joined.select(*[(new[c] if c in new else F.col("row")[c]).alias(c) for c in docs.columns])


def op8_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return line_verdicts(table(spark, sf_dir, "documents")).select("doc_id", "line_no", "n_words", "duplicate", "kept")


def oracle(min_words: int = MIN_WORDS) -> str:
    """An independent rendering: the whole one-word deletion neighbourhood as word lists, without halves or hashes."""
    return rf"""
WITH raw AS (
  SELECT doc_id, unnest(string_split(coalesce(text, ''), chr(10))) AS line, generate_subscripts(string_split(coalesce(text, ''), chr(10)), 1) - 1 AS line_no
  FROM documents
), l AS (
  SELECT DISTINCT doc_id, line_no, trim(regexp_replace(line, '[ \t\x0b\x0c\r]+', ' ', 'g')) AS line FROM raw
), w AS (
  SELECT *, CASE WHEN line = '' THEN 0 ELSE len(string_split(line, ' ')) END AS n FROM l
), f AS (
  SELECT line, n, min((doc_id, line_no)) AS first FROM w WHERE n > 0 GROUP BY line, n
), p AS (
  SELECT line, n, first, string_split(line, ' ') AS ws, unnest(range(1, n + 1)) AS i FROM f WHERE n >= {min_words}
), v AS (
  SELECT line, n, first, i, array_to_string(list_concat(ws[1:i - 1], ws[i + 1:n]), ' ') AS rest FROM p
), sub AS (
  SELECT a.line FROM (SELECT line, first, min(first) OVER (PARTITION BY n, i, rest) AS e FROM v) a WHERE e < first
), pairs AS (
  SELECT DISTINCT v.line AS longer, v.first AS f1, f.line AS shorter, f.first AS f2 FROM v JOIN f ON f.line = v.rest WHERE f.n >= {min_words}
), near AS (
  SELECT line FROM sub UNION SELECT longer FROM pairs WHERE f2 < f1 UNION SELECT shorter FROM pairs WHERE f1 < f2
)
SELECT w.doc_id, CAST(w.line_no AS INTEGER) AS line_no, CAST(w.n AS INTEGER) AS n_words, d.duplicate, d.duplicate = 'none' AS kept
FROM w LEFT JOIN f ON f.line = w.line LEFT JOIN near ON near.line = w.line,
LATERAL (SELECT CASE WHEN w.n = 0 THEN 'none' WHEN (w.doc_id, w.line_no) <> f.first THEN 'exact' WHEN near.line IS NOT NULL THEN 'near' ELSE 'none' END AS duplicate) d
"""


QUERIES = {"op8_line_dedup": op8_line_dedup}
ORACLES = {"op8_line_dedup": oracle()}
