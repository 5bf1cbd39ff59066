"""Near-duplicate vectors: all pairs of a label; on request sorted projection passes in labels beyond a size.

The vectors of a label are compared pair by pair, in blocks, whatever their number: no link is missed, the work grows with
the square of a label.  If a caller names a size, each pass gives every vector of a larger label the signs of its difference from the label's mean along random directions; vectors are sorted by label
and by these bits (so the order is lexicographic in the concatenated hashes), and each is compared with the WINDOW
vectors before it.  The passes of a label grow with its rows and with its density.  Verified pairs are united to
components.  Exact links are then counted inside each component, in blocks of bounded size, so that a dense group has
all of its links however narrow the window.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, fit_columns, parts, table
from .graphs import connected_components, distinct_nodes
from .minhash_dedup import Merger

#: Passes made at once, bits of a code (two longs), vectors before each one that it is compared with.
AT_ONCE, BITS, WINDOW = 4, 124, 256
#: Labels are compared pair by pair in blocks of so many vectors.
PAIR_BLOCK = 8192
#: Chance that the passes miss a pair right at the threshold, if the label is one cloud around its mean.
MISS = 0.001
#: Members of a component are counted in blocks of BLOCK; from MOST blocks on blocks grow, up to LARGEST members.
BLOCK, MOST, LARGEST = 1024, 64, 65536


def directions(size: int, turn: int) -> np.ndarray:
    return np.random.default_rng((size, turn, 90210)).standard_normal((size, BITS))


def code_batches(turns: list[int]):
    """rep, label, vector, passes, centre -> turn, label, code, more, rep, vector, a row for each turn below passes."""
    weights = 1 << np.arange(BITS // 2 - 1, -1, -1, dtype=np.int64)

    def run(batches):
        for batch in batches:
            reps, labels, vectors, centres = (batch.column(c) for c in ("rep", "label", "vector", "centre"))
            passes = batch.column("passes").to_numpy(zero_copy_only=False)
            raw = [np.frombuffer(v.as_buffer(), dtype="<f8") for v in vectors]
            groups: dict[tuple, list[int]] = {}
            for i, (label, v) in enumerate(zip(labels.to_pylist(), raw)):
                groups.setdefault((label, len(v)), []).append(i)
            about = {key: np.array(centres[rows[0]].as_py()) for key, rows in groups.items()}
            for turn in turns:
                codes = np.zeros((len(raw), 2), dtype=np.int64)
                for key, rows in groups.items():
                    bits = (np.stack([raw[i] for i in rows]) - about[key]) @ directions(key[1], turn) > 0
                    codes[rows, 0], codes[rows, 1] = bits[:, : BITS // 2] @ weights, bits[:, BITS // 2 :] @ weights
                at = np.flatnonzero(passes > turn)
                yield pa.RecordBatch.from_arrays(
                    [pa.array([turn] * len(at), pa.int32()), labels.take(pa.array(at)), pa.array(codes[at, 0]), pa.array(codes[at, 1]), reps.take(pa.array(at)), vectors.take(pa.array(at))],
                    names=["turn", "label", "code", "more", "rep", "vector"],
                )

    return run


def linked(rows: list[tuple], start: int, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Positions (i, j), j before i within the window, of rows from `start` on that link: (turn, label, rep, vector) each."""
    unit = [r[3] for r in rows]
    group = np.unique([f"{r[0]}|{len(r[3])}|{r[1]}" for r in rows], return_inverse=True)[1]
    stacked = np.zeros((len(rows), max(map(len, unit))))
    for i, v in enumerate(unit):
        stacked[i, : len(v)] = v
    merger = Merger(len(rows))
    for at in range(start, len(rows), WINDOW):
        low, end = max(0, at - WINDOW), min(len(rows), at + WINDOW)
        back = np.arange(at, end)[:, None] - np.arange(low, end)[None]
        close = (stacked[at:end] @ stacked[low:end].T >= threshold) & (group[at:end, None] == group[None, low:end])
        i, j = np.nonzero(close & (back > 0) & (back <= WINDOW))
        merger.add(i + at, j + low)
    return merger.pairs()


def sum_batches():
    """label, vector -> a row for each label and length that a partition holds: label, size, sums, in parts of bounded number."""
    def run(batches):
        sums: dict[tuple, np.ndarray] = {}

        def rows():
            keys = list(sums)
            return pa.RecordBatch.from_arrays(
                [pa.array([k[0] for k in keys], pa.string()), pa.array([k[1] for k in keys], pa.int64()), pa.array([sums[k].tolist() for k in keys], pa.list_(pa.float64()))],
                names=["label", "size", "sums"],
            )

        for batch in batches:
            for label, v in zip(batch.column("label").to_pylist(), batch.column("vector")):
                x = np.frombuffer(v.as_buffer(), dtype="<f8")
                key = (label, len(x))
                if key in sums:
                    sums[key] += x
                else:
                    sums[key] = x.copy()
            if len(sums) > 1000:
                yield rows()
                sums.clear()
        if sums:
            yield rows()

    return run


def pair_batches(threshold: float):
    """Sorted units (label, size, low, high) of rep, own, vector -> links (u, v) that span what is linked in a unit."""
    def links(low, high, rows):
        reps = np.array([r[0] for r in rows], dtype=np.int64)
        own = np.array([r[1] for r in rows])
        x = np.stack([np.frombuffer(r[2], dtype="<f8") for r in rows])
        left, right = np.flatnonzero(own == low), np.flatnonzero(own == high)
        merger, y = Merger(len(rows)), x[right]
        step = max(1, 4_000_000 // max(1, len(right)))
        for at in range(0, len(left), step):
            some = left[at : at + step]
            i, j = np.nonzero(x[some] @ y.T >= threshold)
            i, j = some[i], right[j]
            merger.add(i[i != j], j[i != j])
        i, j = merger.pairs()
        return pa.RecordBatch.from_arrays([pa.array(reps[i]), pa.array(reps[j])], names=["u", "v"])

    def run(batches):
        unit, held = None, []
        for batch in batches:
            for *now, rep, own, vector in zip(*(batch.column(c).to_pylist() for c in ("label", "size", "low", "high", "rep", "own", "vector"))):
                if now != unit:
                    if len(held) > 1:
                        yield links(unit[2], unit[3], held)
                    unit, held = now, []
                held.append((rep, own, vector))
        if len(held) > 1:
            yield links(unit[2], unit[3], held)

    return run


def in_blocks(rows: DataFrame, keys: list[str], count: str, block: int) -> DataFrame:
    """Rows dealt to the pairs (low, high) of blocks of their unit, `own` being a row's own block.

    A row is written once for each block: MOST times for a unit of MOST * LARGEST rows, and seldom more than that.
    """
    blocks = f"greatest(least(({count} + {block - 1}) div {block}, {MOST}L), ({count} + {LARGEST - 1}) div {LARGEST})"
    dealt = rows.withColumns({"own": F.expr(f"pmod(xxhash64(rep), {blocks})"), "other": F.explode(F.expr(f"sequence(0L, {blocks} - 1)"))})
    dealt = dealt.withColumns({"low": F.least("own", "other"), "high": F.greatest("own", "other")}).repartition(*keys, "low", "high")
    return dealt.sortWithinPartitions(*keys, "low", "high")


def dense_passes(units: DataFrame, big: DataFrame, threshold: float) -> DataFrame:
    """label, size, centre (mean vector) and passes of each big label.

    Two vectors at the threshold, seen from the mean, have an angle that grows with the label's density; a bit parts
    them with that angle over pi.  log2(n / WINDOW) bits must agree for the window to reach.  Once chance pairs pass the
    threshold (spread about twice that of a pair), they connect the label, and passes grow no more.
    """
    sums = units.join(big.select("label", "size"), ["label", "size"], "left_semi").select("label", "vector")
    sums = sums.mapInArrow(sum_batches(), "label string, size long, sums array<double>").select("label", "size", F.posexplode("sums"))
    sums = sums.groupBy("label", "size", "pos").agg(F.sum("col").alias("s")).groupBy("label", "size").agg(F.sort_array(F.collect_list(F.struct("pos", "s"))).alias("sums"))
    out = sums.join(big, ["label", "size"]).withColumn("centre", F.expr("transform(sums, x -> x.s / n)"))
    pair = 1 - threshold
    out = out.withColumn("spread", F.expr(f"greatest(1 - aggregate(centre, 0D, (a, x) -> a + x * x), {2.25 * pair}D)"))
    out = out.withColumn("agree", F.expr(f"1 - 2 * asin(least(1D, sqrt({pair / 2}D / spread))) / pi()"))
    out = out.withColumn("hit", F.expr(f"least(0.99D, pow(agree, greatest(1D, log2(n / {WINDOW}))))"))
    return out.select("label", "size", "centre", F.expr(f"cast(ceil(ln({MISS}D) / ln(1 - hit)) as int)").alias("passes"))


EDGES = "u long, v long, part int, turn int, label string, rep long, vector binary"


def window_batches(threshold: float):
    """Sorted rows -> links (u, v), and each partition's first and last WINDOW rows for the seams between partitions."""
    def run(batches):
        part, carry, first = TaskContext.get().partitionId(), [], 0

        def seam(rows, side):
            kinds = (pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.string(), pa.int64(), pa.binary())
            cols = [[None] * len(rows), [None] * len(rows), [side] * len(rows), [r[0] for r in rows], [r[1] for r in rows], [r[2] for r in rows], [r[3].tobytes() for r in rows]]
            return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=["u", "v", "part", "turn", "label", "rep", "vector"])

        for batch in batches:
            if not batch.num_rows:
                continue
            new = list(zip(*(batch.column(c).to_pylist() for c in ("turn", "label", "rep")), (np.frombuffer(v.as_buffer(), dtype="<f8") for v in batch.column("vector"))))
            if first < WINDOW:
                yield seam(new[: WINDOW - first], 2 * part - 1)
                first += len(new)
            rows = carry + new
            i, j = linked(rows, len(carry), threshold)
            reps = np.array([r[2] for r in rows], dtype=np.int64)
            empty = pa.nulls(len(i))
            yield pa.RecordBatch.from_arrays(
                [pa.array(reps[i]), pa.array(reps[j]), empty.cast(pa.int32()), empty.cast(pa.int32()), empty.cast(pa.string()), empty.cast(pa.int64()), empty.cast(pa.binary())],
                names=["u", "v", "part", "turn", "label", "rep", "vector"],
            )
            carry = rows[-WINDOW:]
        if carry:
            yield seam(carry, 2 * part)

    return run


def seam_batches(threshold: float):
    """The last rows of a partition and the first of the next, at most two windows a seam -> links."""
    def run(batches):
        seams: dict[int, tuple[list, list]] = {}
        for batch in batches:
            for side, turn, label, rep, vector in zip(*(batch.column(c).to_pylist() for c in ("part", "turn", "label", "rep", "vector"))):
                # the tail of partition p is side 2p, the head of partition p + 1 is side 2p + 1
                seams.setdefault(side >> 1, ([], []))[side & 1].append((turn, label, rep, np.frombuffer(vector, dtype="<f8")))
        for tail, head in seams.values():
            if tail and head:
                rows = tail + head
                i, j = linked(rows, len(tail), threshold)
                reps = np.array([r[2] for r in rows], dtype=np.int64)
                yield pa.RecordBatch.from_arrays([pa.array(reps[i]), pa.array(reps[j])], names=["u", "v"])

    return run


def count_batches(threshold: float):
    """Sorted units (component, low, high) of rep, own, copies, vector -> rep, n: copies of the others that it links with."""
    def counts(low, high, rows):
        reps = np.array([r[0] for r in rows], dtype=np.int64)
        own = np.array([r[1] for r in rows])
        copies = np.array([r[2] for r in rows], dtype=np.int64)
        x = np.stack([np.frombuffer(r[3], dtype="<f8") for r in rows])
        left, right = np.flatnonzero(own == low), np.flatnonzero(own == high)
        total, y = np.zeros(len(rows), dtype=np.int64), x[right]
        step = max(1, 4_000_000 // max(1, len(right)))
        for at in range(0, len(left), step):  # a slice of the left block against the right one at a time
            some = left[at : at + step]
            close = x[some] @ y.T >= threshold
            if low == high:
                close[np.arange(len(some)), at + np.arange(len(some))] = False
            else:
                total[right] += copies[some] @ close
            total[some] += close @ copies[right]
        return pa.RecordBatch.from_arrays([pa.array(reps), pa.array(total)], names=["rep", "n"])

    def run(batches):
        unit, held = None, []
        for batch in batches:
            for *now, rep, own, copies, vector in zip(*(batch.column(c).to_pylist() for c in ("component", "low", "high", "rep", "own", "copies", "vector"))):
                if now != unit:
                    if len(held) > 1:
                        yield counts(unit[1], unit[2], held)
                    unit, held = now, []
                held.append((rep, own, copies, vector))
        if len(held) > 1:
            yield counts(unit[1], unit[2], held)

    return run


def unit_vectors():
    def run(batches):
        for batch in batches:
            out = []
            for v in batch.column("embedding").to_pylist():
                x = np.array(v, dtype="<f8")
                x = x / np.abs(x).max()
                out.append((x / np.sqrt((x * x).sum())).tobytes())
            yield pa.RecordBatch.from_arrays([batch.column(c) for c in ("rep", "label", "copies")] + [pa.array(out, pa.binary())], names=["rep", "label", "copies", "vector"])

    return run


def near_vectors(vectors: DataFrame, threshold: float = 0.98, all_pairs: int | None = None) -> DataFrame:
    """vec_id, n_links, component_id and kept of every row of (vec_id, embedding, label).

    Only vectors of equal label and length are compared, by cosine in double precision.  A null label or vec_id, and a
    vector that is null, empty, zero or holds null or non-finite components, links with nothing; its component is its
    own vec_id.  Equal vectors are copies of one another: they collapse to one representative with a count and link
    with each other, repeated rows too.  Rows that repeat a vec_id with another vector or label are vectors of their own.
    An empty table gives an empty result.  All links are found, unless `all_pairs` is given: then labels of more different
    vectors than that get passes, which may miss some.
    """
    scratch = Scratch(vectors.sparkSession, "embeddings")
    rows = fit_columns(vectors, {"vec_id": "long", "embedding": "array<double>", "label": "string"})
    finite = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < F.lit(float("inf"))))
    usable = F.expr("vec_id is not null and label is not null and embedding is not null and size(embedding) > 0") & finite & F.exists("embedding", lambda x: x != 0)
    rows = rows.withColumn("usable", F.coalesce(usable, F.lit(False))).withColumns({"h1": F.xxhash64("label", "embedding"), "h2": F.xxhash64(F.lit(1), "embedding")})
    rows = scratch.save(rows, "rows")
    classes = rows.where("usable").groupBy("label", "h1", "h2").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies"), F.first("embedding").alias("embedding"))
    classes = scratch.save(distinct_nodes(scratch.save(classes, "classes").withColumn("low", F.col("rep")), scratch, ["label", "h1", "h2"]), "nodes")
    units = scratch.save(classes.select("rep", "label", "copies", "embedding").mapInArrow(unit_vectors(), "rep long, label string, copies long, vector binary"), "vectors")
    units_sized = units.withColumn("size", F.expr("cast(octet_length(vector) div 8 as long)"))
    sizes = scratch.save(units_sized.groupBy("label", "size").agg(F.count("*").alias("n")).where("n > 1"), "sizes")
    whole = units_sized.join(sizes if all_pairs is None else sizes.where(f"n <= {all_pairs}"), ["label", "size"])
    dealt = in_blocks(whole, ["label", "size"], "n", PAIR_BLOCK).select("label", "size", "low", "high", "rep", "own", "vector")
    links = scratch.save(dealt.mapInArrow(pair_batches(threshold), "u long, v long"), "pairs")
    scratch.tidy()
    last = 0
    if all_pairs is not None:
        plan = scratch.save(dense_passes(units_sized, sizes.where(f"n > {all_pairs}"), threshold), "passes")
        last = plan.agg(F.max("passes")).first()[0] or 0
    for at in range(0, last, AT_ONCE):
        turns = list(range(at, at + AT_ONCE))
        coded = units_sized.join(plan.where(f"passes > {at}"), ["label", "size"]).select("rep", "label", "vector", "passes", "centre")
        coded = coded.mapInArrow(code_batches(turns), "turn int, label string, code long, more long, rep long, vector binary")
        ordered = coded.repartitionByRange(parts(scratch.spark), "turn", "label", "code", "more", "rep").sortWithinPartitions("turn", "label", "code", "more", "rep")
        passed = scratch.save(ordered.mapInArrow(window_batches(threshold), EDGES), "passed")
        seams = passed.where("part is not null").withColumn("seam", F.expr("shiftright(part, 1)")).repartition("seam")
        across = seams.select("part", "turn", "label", "rep", "vector").mapInArrow(seam_batches(threshold), "u long, v long")
        here = scratch.save(passed.where("u is not null").select("u", "v").unionByName(across).distinct(), "found")
        links = links.unionByName(here)
        scratch.drop(passed)
        scratch.tidy()
    comp = scratch.save(connected_components(links, scratch), "components")
    sized = comp.join(comp.groupBy("component").agg(F.count("*").alias("members")), "component")
    members = sized.join(units, F.col("id") == F.col("rep")).drop("id")
    dealt = in_blocks(members, ["component"], "members", BLOCK).select("component", "low", "high", "rep", "own", "copies", "vector")
    counted = dealt.mapInArrow(count_batches(threshold), "rep long, n long").groupBy("rep").agg(F.sum("n").alias("n"))
    fate = classes.select("label", "h1", "h2", "rep", "low", "copies").join(comp.withColumnRenamed("id", "rep"), "rep", "left").join(counted, "rep", "left")
    fate = scratch.save(fate.withColumn("component", F.coalesce("component", "rep")), "fate")
    lowest = fate.groupBy("component").agg(F.min("low").alias("found"))
    fate = fate.join(lowest, "component").select(
        "label", "h1", "h2", F.lit(True).alias("usable"), "found",
        (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("links"),
    )
    out = rows.join(fate, ["label", "h1", "h2", "usable"], "left")
    component = F.coalesce("found", "vec_id")
    return out.select("vec_id", F.coalesce("links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"))


def op7_near_vectors(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(table(spark, sf_dir, "embeddings"))


#: All pairs of a label, and reachability along the links.
ORACLE = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
  WHERE vec_id IS NOT NULL AND label IS NOT NULL AND len(embedding) > 0 AND list_count(embedding) = len(embedding)
    AND len(list_filter(embedding, lambda x: NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0
), l AS MATERIALIZED (
  SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
  WHERE list_cosine_similarity(a.e, b.e) >= 0.98
), r AS (
  SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON l.a = r.b
), c AS (SELECT a, min(b) AS low FROM r GROUP BY a), n AS (SELECT a, count(*) AS n FROM l GROUP BY a)
SELECT vec_id, CAST(coalesce(n, 0) AS BIGINT) AS n_links, CAST(least(vec_id, coalesce(low, vec_id)) AS BIGINT) AS component_id, vec_id <= coalesce(low, vec_id) AS kept
FROM embeddings LEFT JOIN c ON c.a = vec_id LEFT JOIN n ON n.a = vec_id
"""

QUERIES = {"op7_near_vectors": op7_near_vectors}
ORACLES = {"op7_near_vectors": ORACLE}
