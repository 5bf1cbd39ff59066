"""Quality rules: base rules on counts, then robust multivariate outliers by minimum-covariance-determinant estimates.

Everything is DataFrame functions.  Each text gives a vector of transformed statistics; for each language and
source a robust centre and scatter are found by concentration steps (keep the H nearest, re-estimate, repeat) from two
starts, of which that with the lesser determinant counts, and texts whose Mahalanobis distance passes a chi-square cut
are rejected.  Groups with too few texts are pooled by
language, and those left by all.  Group sums are combined before they are shuffled, and the H-quantile comes from
counts of distance bins, so no group is ever gathered in one task.
"""

from __future__ import annotations

import math
from functools import reduce
from statistics import NormalDist

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import Scratch, fit_columns, table

#: Fewer texts than this and a group is pooled with others.
MIN_GROUP = 100
#: Share of a group that the concentration steps keep, and how many steps are made.
CORE, STEPS = 0.75, 5
#: Tables of groups are broadcast up to so many groups (two rows of about 250 bytes each); beyond, they are joined by shuffles.
BROADCAST_GROUPS = 20_000
#: Texts beyond this chi-square probability are outliers.
CUT = 1 - 1e-6
#: Transformed statistics with the least standard deviation each is given: spread below it is noise of counting.
FEATURES = {
    "log_words": ("ln(n_words)", 0.8),
    "word_length": ("word_chars / n_words", 0.3),
    "symbols": ("sqrt(n_symbols / n_words)", 0.05),
    "dup_lines": ("sqrt(n_dup_lines / greatest(n_lines, 1))", 0.2),
    "repeats": ("sqrt(n_repeat_words / n_words)", 0.2),
}
SYMBOLS = "#*$%&|<>"
NAMES = list(FEATURES)


def chi_square_cdf(x: float, dof: int) -> float:
    a, half = dof / 2, x / 2
    term = total = 1 / a
    for k in range(1, 500):
        term *= half / (a + k)
        total += term
    return total * math.exp(-half + a * math.log(half) - math.lgamma(a))


def chi_square_quantile(p: float, dof: int) -> float:
    low, high = 0.0, dof * (1 - 2 / (9 * dof) + NormalDist().inv_cdf(p) * math.sqrt(2 / (9 * dof))) ** 3 * 4 + 10
    for _ in range(200):
        mid = (low + high) / 2
        low, high = (mid, high) if chi_square_cdf(mid, dof) < p else (low, mid)
    return (low + high) / 2


def with_statistics(df: DataFrame) -> DataFrame:
    """Adds n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words and n_lines (lines with a word) of `text`."""
    df = df.withColumn("_t", F.coalesce("text", F.lit("")))
    df = df.withColumns({
        "_words": F.expr("array_remove(split(_t, '[ \\\\t-\\\\r]+'), '')"),
        "_lines": F.expr("filter(split(_t, '\\n'), x -> x rlike '[^ \\\\t-\\\\r]')"),
    })
    df = df.withColumns({
        "n_words": F.size("_words").cast("long"),
        "word_chars": F.expr("cast(char_length(array_join(_words, '')) as long)"),
        "n_symbols": (F.octet_length("_t") - F.octet_length(reduce(lambda x, c: F.replace(x, F.lit(c), F.lit("")), SYMBOLS, F.col("_t")))).cast("long"),
        "n_lines": F.size("_lines").cast("long"),
        "n_dup_lines": F.expr("cast(size(_lines) - size(array_distinct(_lines)) as long)"),
    })
    # windows in order of a hash, then of their words and position: equal ones stand together, whatever the hash
    df = df.withColumn("_windows", F.expr(
        "CASE WHEN n_words < 4 THEN array() ELSE sort_array(transform(sequence(0, size(_words) - 3), "
        "i -> named_struct('h', xxhash64(_words[i], _words[i + 1], _words[i + 2]), 'a', _words[i], 'b', _words[i + 1], 'c', _words[i + 2], 'at', i))) END"
    ))
    same = "coalesce(x.h = {o}.h AND x.a = {o}.a AND x.b = {o}.b AND x.c = {o}.c, false)"
    df = df.withColumn("_twice", F.expr(
        f"sort_array(transform(filter(_windows, (x, k) -> {same.format(o='get(_windows, k - 1)')} OR {same.format(o='get(_windows, k + 1)')}), x -> x.at))"
    ))
    df = df.withColumn("n_repeat_words", F.expr(
        "aggregate(transform(_twice, (p, k) -> least(3L, coalesce(get(_twice, k + 1) - p, 3L))), 0L, (a, x) -> a + x)"
    ))
    return df.drop("_t", "_words", "_lines", "_windows", "_twice")


def _row_failed() -> Column:
    return F.expr("n_words < 50 OR 100 * n_repeat_words > 50 * n_words")


class _Estimates:
    """Centres and scatters of each group as columns of a small table, and distances from them as expressions.

    Two deterministic starts are concentrated side by side: medians with quartile ranges, and means with covariances of
    all.  Of the subsets that they end in, that of the lesser determinant counts.
    """

    STARTS = ("quartiles", "moments")

    def __init__(self, scratch: Scratch, small: bool):
        self.scratch = scratch
        #: How a table of groups meets the rows: broadcast where the number of groups was counted and is small.
        self.near = F.broadcast if small else lambda df: df

    def cholesky(self, groups: DataFrame) -> DataFrame:
        """From c_i and s_i_j (i >= j) to the lower factor l_i_j and log_det; the floors on the diagonal keep it regular."""
        for i, a in enumerate(NAMES):
            for j in range(i + 1):
                inner = " + ".join(f"l_{i}_{k} * l_{j}_{k}" for k in range(j)) or "0"
                if i == j:
                    groups = groups.withColumn(f"l_{i}_{i}", F.expr(f"sqrt(greatest(s_{i}_{i} - ({inner}), {FEATURES[a][1] ** 2 * 1e-3}))"))
                else:
                    groups = groups.withColumn(f"l_{i}_{j}", F.expr(f"(s_{i}_{j} - ({inner})) / l_{j}_{j}"))
        keep = [f"c_{i}" for i in range(len(NAMES))] + [f"l_{i}_{j}" for i in range(len(NAMES)) for j in range(i + 1)]
        log_det = F.expr(" + ".join(f"2 * ln(l_{i}_{i})" for i in range(len(NAMES)))).alias("log_det")
        return groups.select("unit", "start", *keep, log_det)

    def moments(self, rows: DataFrame, keys: list[str], grow: float) -> DataFrame:
        """Means and covariances, the latter grown by a factor, with the least spreads on the diagonal."""
        pairs = [(i, j) for i in range(len(NAMES)) for j in range(i + 1)]
        sums = rows.groupBy(*keys).agg(
            *[F.avg(a).alias(f"c_{i}") for i, a in enumerate(NAMES)], *[F.avg(F.expr(f"{NAMES[i]} * {NAMES[j]}")).alias(f"m_{i}_{j}") for i, j in pairs],
        )
        return sums.withColumns({
            f"s_{i}_{j}": F.expr(f"{grow} * (m_{i}_{j} - c_{i} * c_{j})" + (f" + {FEATURES[NAMES[i]][1] ** 2}" if i == j else "")) for i, j in pairs
        })

    def start(self, rows: DataFrame) -> DataFrame:
        quart = rows.groupBy("unit").agg(*[F.percentile_approx(a, [0.25, 0.5, 0.75], 1000).alias(f"q_{i}") for i, a in enumerate(NAMES)])
        cols = {"start": F.lit(0)}
        for i, a in enumerate(NAMES):
            cols[f"c_{i}"] = F.expr(f"q_{i}[1]")
            for j in range(i + 1):
                cols[f"s_{i}_{j}"] = F.expr(f"pow((q_{i}[2] - q_{i}[0]) / 1.349, 2) + {FEATURES[a][1] ** 2}") if i == j else F.lit(0.0)
        all_ = self.moments(rows, ["unit"], 1.0).withColumn("start", F.lit(1))
        return self.scratch.save(self.cholesky(quart.withColumns(cols)).unionByName(self.cholesky(all_)), "start")

    def distances(self, rows: DataFrame, groups: DataFrame) -> DataFrame:
        """Squared distances of each row from each estimate of its group."""
        out = rows.join(self.near(groups.drop("log_det")), "unit", "left")
        for i, a in enumerate(NAMES):
            inner = "".join(f" - l_{i}_{j} * y_{j}" for j in range(i))
            out = out.withColumn(f"y_{i}", F.expr(f"({a} - c_{i}{inner}) / l_{i}_{i}"))
        total = " + ".join(f"y_{i} * y_{i}" for i in range(len(NAMES)))
        drop = [c for c in groups.columns if c.startswith(("c_", "l_"))] + [f"y_{i}" for i in range(len(NAMES))]
        return out.withColumn("distance", F.expr(total)).drop(*drop)

    def concentrate(self, rows: DataFrame, groups: DataFrame) -> DataFrame:
        bin_ = F.expr("cast(floor(50 * ln(1 + least(distance, 1e15))) as int)")
        counts = self.distances(rows, groups).groupBy("unit", "start", bin_.alias("bin")).agg(F.count("*").alias("n"))
        by_bin = W.partitionBy("unit", "start").orderBy("bin")  # a row per bin: at most 1,730 in a group, whatever its size
        reach = counts.withColumns({"upto": F.sum("n").over(by_bin), "all": F.sum("n").over(W.partitionBy("unit", "start"))}).where(
            F.expr(f"upto >= {CORE} * all")
        ).groupBy("unit", "start").agg(F.min("bin").alias("reach"))
        # written with the groups, so that the rows meet one small table and none of them is shuffled by its group
        within = self.scratch.save(groups.join(reach, ["unit", "start"]), "reach")
        core = self.distances(rows, within).where(bin_ <= F.col("reach"))
        dof = len(NAMES)
        grow = CORE / chi_square_cdf(chi_square_quantile(CORE, dof), dof + 2)
        return self.scratch.save(self.cholesky(self.moments(core, ["unit", "start"], grow)), "step")

    def least(self, groups: DataFrame) -> DataFrame:
        """The estimate of the least determinant of each group."""
        rest = [c for c in groups.columns if c not in ("unit", "start")]
        best = groups.groupBy("unit").agg(F.min_by(F.struct(*rest), F.struct("log_det", "start")).alias("best"))
        return self.scratch.save(best.select("unit", "best.*"), "least")


def judged(docs: DataFrame, carry: bool = False) -> DataFrame:
    """doc_id, the counts, base_failed, kept and distance of every row; with `carry`, the row itself as `row`.

    Null and empty texts have no words and fail the base rules.  Null languages and sources are groups of their
    own, repeated rows are judged alike, and an empty table gives an empty result.  Base failures have no
    distance and take no part in the estimates.
    """
    scratch = Scratch(docs.sparkSession, "quality")
    own = fit_columns(docs, {"doc_id": "long", "text": "string", "lang": "string", "source": "string"})
    if carry:
        own = docs.select(F.struct("*").alias("row")).select(
            "row", F.expr("row.doc_id"), F.expr("row.text"), F.expr("row.lang"), F.expr("row.source")
        )
    rows = with_statistics(own).drop("text").withColumn("base_failed", _row_failed())
    rows = scratch.save(rows, "statistics")
    good = rows.where("NOT base_failed").select(
        "lang", "source", *[F.when(F.col("n_words") > 0, F.expr(e)).otherwise(0.0).alias(n) for n, (e, _) in FEATURES.items()]
    )
    sizes = good.groupBy("lang", "source").agg(F.count("*").alias("n")).withColumn("fits", F.expr(f"n >= {MIN_GROUP}"))
    langs = sizes.withColumn("of_lang", F.sum(F.when(~F.col("fits"), F.col("n"))).over(W.partitionBy("lang")))
    units = scratch.save(langs.select(
        "lang", "source",
        F.when(F.col("fits"), F.xxhash64(F.lit(2), "lang", "source")).when(F.col("of_lang") >= MIN_GROUP, F.xxhash64(F.lit(1), "lang")).otherwise(0).alias("unit"),
    ), "units")

    small = units.count() <= BROADCAST_GROUPS
    near = F.broadcast if small else lambda df: df

    def grouped(df: DataFrame) -> DataFrame:
        unit = units.select(F.col("lang").alias("_l"), F.col("source").alias("_s"), "unit")
        return df.join(near(unit), F.col("lang").eqNullSafe(F.col("_l")) & F.col("source").eqNullSafe(F.col("_s")), "left").drop("_l", "_s")

    members = scratch.save(grouped(good).select("unit", *NAMES), "vectors")
    estimates = _Estimates(scratch, small)
    groups = estimates.start(members)
    for _ in range(STEPS):
        groups = estimates.concentrate(members, groups)
    groups = estimates.least(groups)
    vectors = rows.withColumns({n: F.when(F.col("n_words") > 0, F.expr(e)).otherwise(0.0) for n, (e, _) in FEATURES.items()})
    out = estimates.distances(grouped(vectors), groups).withColumn("distance", F.when(~F.col("base_failed"), F.sqrt("distance")))
    limit = math.sqrt(chi_square_quantile(CUT, len(NAMES)))
    return out.withColumn("kept", ~F.col("base_failed") & (F.coalesce("distance", F.lit(0.0)) <= limit)).select(
        "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "distance",
        *(["row"] if carry else []),
    )


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return judged(table(spark, sf_dir, "documents"))


QUERIES = {"op5_quality": op5_quality}
