"""Near-duplicate documents: b-bit MinHash signatures found by a multi-index Hamming join, confirmed on full sets.

A signature has 40 symbols of 16 bits.  It is split into 10 chunks of 4 symbols.  By pigeonhole two signatures
that differ in at most 19 symbols agree on some chunk but for at most one symbol, so each document is filed under
every chunk with each one of its symbols masked: 40 exact keys, and every pair within that signature distance
meets under one of them.  At similarity 0.85 more than 19 of 40 symbols differ with a probability of about
1e-7, at 0.8 about 2e-5.

Groups of copies never become all pairs.  Equal sets collapse to one representative.  Each key's members are first
compared with one centre, its lowest, and merged where their full sets confirm it.  Keys whose members are then not
all in one component are compared by signature in blocks of bounded size, which gives the candidates; one more round
compares them with a centre of their key.  Last, pairs whose signatures, set sizes and private shingles (those of a set
that no other candidate has) still allow the similarity join members to clusters, and each cluster's full sets are compared exactly,
again in blocks, by products of incidence matrices.  Blocks give spanning links alone, never their pairs.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import Scratch, fit_columns, table
from .graphs import connected_components, distinct_nodes
from .words import WordHasher, mix, shingle_sets, whitespace

SYMBOLS, CHUNK = 40, 4
CHUNKS = SYMBOLS // CHUNK
#: Each chunk may hide one differing symbol, so this many differences always leave a chunk with at most one.
REACH = 2 * CHUNKS - 1
STAR_ROUNDS = 1
#: Members of a key, and full sets of a cluster, that are compared in one block; larger groups are dealt to pairs of blocks.
BLOCK, SET_BLOCK = 4096, 1024


def keys_of(signature: str) -> str:
    """SQL for the keys of a signature (one long a chunk): three symbols, with the chunk and the masked place above them."""
    out = []
    for c in range(CHUNKS):
        x = f"{signature}[{c}]"
        holes = (
            f"shiftrightunsigned({x}, 16)",
            f"(shiftleft(shiftrightunsigned({x}, 32), 16) | ({x} & 65535L))",
            f"(shiftleft(shiftrightunsigned({x}, 48), 32) | ({x} & 4294967295L))",
            f"({x} & 281474976710655L)",
        )
        out += [f"({hole} | {(c * CHUNK + h) << 48}L)" for h, hole in enumerate(holes)]
    return f"array({', '.join(out)})"


def within_reach(a: str, b: str) -> Column:
    """Whether two signatures differ in at most REACH symbols: each 16-bit lane of the exclusive or is folded to its lowest bit."""
    total = F.lit(0)
    for c in range(CHUNKS):
        x = F.col(a)[c].bitwiseXOR(F.col(b)[c])
        # bits 0 and 8, then 0, 4, 8, 12, and so on: after four folds the lowest bit of a lane holds the whole lane
        for step in (8, 4, 2, 1):
            x = x.bitwiseOR(F.shiftrightunsigned(x, step))
        total = total + F.bit_count(x.bitwiseAND(F.lit(0x0001000100010001)))
    return total <= REACH


def signature_batches(ngram: int):
    seeds = np.random.default_rng(20240611).integers(1, 1 << 63, size=(2, SYMBOLS), dtype=np.int64).astype(np.uint64)
    mul, add = seeds[0] | np.uint64(1), seeds[1]
    lanes = np.array([1 << 16 * i for i in range(CHUNK)], dtype=np.uint64)

    def signature_of(found: np.ndarray) -> np.ndarray:
        low = np.full(SYMBOLS, np.iinfo(np.uint64).max, dtype=np.uint64)
        for at in range(0, len(found), 8192):
            low = np.minimum(low, mix(found[at:at + 8192, None] * mul + add).min(axis=0))
        return ((low & np.uint64(0xFFFF)).reshape(-1, CHUNK) * lanes).sum(axis=1, dtype=np.uint64).view(np.int64)

    def run(batches):
        hasher = WordHasher(whitespace())
        for batch in batches:
            n, hi, lo, signatures = [], [], [], []
            for found in shingle_sets(batch.column("text").to_pylist(), ngram, hasher):
                n.append(len(found))
                hi.append(int(np.bitwise_xor.reduce(mix(found))) if len(found) else 0)
                lo.append(int(mix(found ^ np.uint64(0x5851F42D4C957F2D)).sum(dtype=np.uint64)) if len(found) else 0)
                signatures.append(signature_of(found) if len(found) else None)
            yield pa.RecordBatch.from_arrays([
                batch.column("doc_id"), batch.column("text_key"), pa.array(n, pa.int64()),
                pa.array(np.array(hi, dtype=np.uint64).view(np.int64)), pa.array(np.array(lo, dtype=np.uint64).view(np.int64)),
                pa.array(signatures, pa.list_(pa.int64())),
            ], names=["doc_id", "text_key", "n", "hi", "lo", "signature"])

    return run


def verify_batches(ngram: int, num: int, den: int):
    def run(batches):
        hasher = WordHasher(whitespace())
        for batch in batches:
            us, vs, keep = batch.column("u"), batch.column("v"), []
            known: dict = {}
            texts = [batch.column("text_u").to_pylist(), batch.column("text_v").to_pylist()]
            for i in range(batch.num_rows):
                pair = []
                for side in (0, 1):
                    text = texts[side][i]
                    if text not in known:
                        if len(known) > 512:
                            known.clear()
                        known[text] = next(shingle_sets([text], ngram, hasher))
                    pair.append(known[text])
                a, b = pair
                shared = len(np.intersect1d(a, b, assume_unique=True))
                keep.append(den * shared >= num * (len(a) + len(b) - shared) and shared > 0)
            mask = pa.array(keep, pa.bool_())
            yield pa.RecordBatch.from_arrays([us.filter(mask), vs.filter(mask)], names=["u", "v"])

    return run


def shingle_batches(ngram: int):
    """A row for each shingle of each text: rep, shingle."""
    def run(batches):
        hasher = WordHasher(whitespace())
        for batch in batches:
            ids = batch.column("rep").to_pylist()
            for doc_id, found in zip(ids, shingle_sets(batch.column("text").to_pylist(), ngram, hasher)):
                for at in range(0, len(found), 50_000):
                    part = found[at:at + 50_000].view(np.int64)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(part), doc_id, np.int64)), pa.array(part)], names=["rep", "shingle"])

    return run


class Merger:
    """Union-find over 0..n-1 fed with arrays of pairs; keeps a spanning pair for each merge."""

    def __init__(self, n: int):
        self.root, self.kept = np.arange(n), []

    def add(self, i: np.ndarray, j: np.ndarray) -> None:
        while True:
            a, b = self.root[i], self.root[j]
            differ = np.flatnonzero(a != b)
            if not len(differ):
                return
            i, j, a, b = i[differ], j[differ], a[differ], b[differ]
            # each higher root takes one of its lower partners; chains are then flattened
            high, at = np.unique(np.maximum(a, b), return_index=True)
            low = np.minimum(a, b)[at]
            self.kept.append(np.stack([i[at], j[at]]))
            up = np.arange(len(self.root))
            up[high] = low
            while not np.array_equal(up, up[up]):
                up = up[up]
            self.root = up[self.root]

    def pairs(self) -> tuple[np.ndarray, np.ndarray]:
        return tuple(np.concatenate(self.kept, axis=1)) if self.kept else (np.empty(0, np.int64),) * 2


def block_batches(num: int, den: int, spanning: bool):
    """Compares the members of each (key, low, high) unit by signature, in slices.

    With `spanning`, gives links that span what is connected by allowed pairs of different components;
    without, gives every member that has such a partner.
    """
    def compare(reps, comps, sizes, own, signatures):
        symbols = np.frombuffer(signatures.tobytes(), dtype="<u2").reshape(len(reps), SYMBOLS)
        order = np.argsort(sizes, kind="stable")
        reps, comps, sizes, own, symbols = reps[order], comps[order], sizes[order], own[order], symbols[order]
        merger, seen = Merger(len(reps)), np.zeros(len(reps), dtype=bool)
        step = max(1, 2_000_000 // (len(reps) * SYMBOLS))
        for at in range(0, len(reps), step):
            rows = slice(at, at + step)
            # sets are in order of size, so a set meets itself and larger ones up to den/num of its size
            cols = slice(at, np.searchsorted(sizes, den * sizes[rows][-1] // num, side="right"))
            differ = (symbols[rows, None, :] != symbols[None, cols, :]).sum(axis=2, dtype=np.uint8)
            i, j = np.nonzero((differ <= REACH) & (comps[rows, None] != comps[None, cols]))
            i, j = i + at, j + at
            shared = np.minimum(own[i], own[j])
            allowed = (den * shared >= num * (sizes[i] + sizes[j] - shared)) & (den * np.minimum(sizes[i], sizes[j]) >= num * np.maximum(sizes[i], sizes[j]))
            i, j = i[allowed], j[allowed]
            if spanning:
                merger.add(i, j)
            seen[i] = seen[j] = True
        if spanning:
            i, j = merger.pairs()
            return reps[i], reps[j]
        return (reps[seen],)

    def out(*cols):
        return pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["u", "v"] if spanning else ["rep"])

    def run(batches):
        held = None
        for batch in batches:
            if not batch.num_rows:
                continue
            cols = [batch.column(c).to_numpy(zero_copy_only=False) for c in ("key", "low", "high", "rep", "comp", "size", "common")]
            cols.append(batch.column("signature").flatten().to_numpy(zero_copy_only=False).reshape(-1, CHUNKS))
            held = cols if held is None else [np.concatenate(x) for x in zip(held, cols)]
            change = np.flatnonzero((held[0][1:] != held[0][:-1]) | (held[1][1:] != held[1][:-1]) | (held[2][1:] != held[2][:-1])) + 1
            starts = [0, *change.tolist()]
            for s, e in zip(starts, starts[1:]):
                if e - s > 1:
                    yield out(*compare(*(c[s:e] for c in held[3:])))
            held = [c[starts[-1]:] for c in held]
        if held is not None and len(held[0]) > 1:
            yield out(*compare(*held[3:]))

    return run


def exact_batches(ngram: int, num: int, den: int):
    """Spanning links between the different components of each (cluster, low, high) unit, from full shingle sets."""
    def links(reps, comps, texts):
        hasher = WordHasher(whitespace())
        sets = list(shingle_sets(texts, ngram, hasher))
        sizes = np.array([len(x) for x in sets])
        known, column, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
        row = np.repeat(np.arange(len(sets)), sizes)
        number = np.cumsum(count > 1) - 1  # what one set alone holds is shared with none
        both = count[column] > 1
        row, column = row[both], number[column[both]]
        shared = np.zeros((len(sets), len(sets)), dtype=np.float32)
        order = np.argsort(column, kind="stable")
        row, column = row[order], column[order]
        for at in range(0, int(number[-1]) + 1, 4096):
            s, e = np.searchsorted(column, (at, at + 4096))
            part = np.zeros((len(sets), 4096), dtype=np.float32)
            part[row[s:e], column[s:e] - at] = 1
            shared += part @ part.T
        shared = shared.astype(np.int64)
        i, j = np.nonzero((den * shared >= num * (sizes[:, None] + sizes[None] - shared)) & (comps[:, None] != comps[None]))
        merger = Merger(len(sets))
        merger.add(i, j)
        i, j = merger.pairs()
        return pa.RecordBatch.from_arrays([pa.array(reps[i]), pa.array(reps[j])], names=["u", "v"])

    def run(batches):
        unit, held = None, []
        for batch in batches:
            cols = [batch.column(c).to_pylist() for c in ("cluster", "low", "high", "rep", "comp", "text")]
            for *now, rep, comp, text in zip(*cols):
                if now != unit:
                    if len(held) > 1:
                        r, c, t = zip(*held)
                        yield links(np.array(r), np.array(c), t)
                    unit, held = now, []
                held.append((rep, comp, text))
        if len(held) > 1:
            r, c, t = zip(*held)
            yield links(np.array(r), np.array(c), t)

    return run


def in_units(rows: DataFrame, group: str, count: str, block: int) -> DataFrame:
    """Deals the rows of each group to units (low, high) of two blocks each; a group within one block is one unit."""
    blocks = f"(({count} + {block - 1}) div {block})"
    dealt = rows.withColumns({"own": F.expr(f"pmod(xxhash64(rep), {blocks})"), "other": F.explode(F.expr(f"sequence(0L, {blocks} - 1)"))})
    return dealt.withColumns({"low": F.least("own", "other"), "high": F.greatest("own", "other")}).repartition(group, "low", "high").sortWithinPartitions(
        group, "low", "high"
    )


class _Finder:
    def __init__(self, docs: DataFrame, scratch: Scratch, ngram: int, num: int, den: int):
        self.scratch, self.ngram, self.num, self.den = scratch, ngram, num, den
        self.docs = docs

    def reachable(self, pairs: DataFrame) -> DataFrame:
        """The pairs (u, v) whose signatures, set sizes and private shingles allow a link."""
        u, v = (self.signed.select(*[F.col(c).alias(f"{c}_{x}") for c in ("rep", "size", "common", "signature")]) for x in "uv")
        both = pairs.join(u, F.col("u") == F.col("rep_u")).join(v, F.col("v") == F.col("rep_v"))
        fits = f"{self.den} * least({{0}}_u, {{0}}_v) >= {self.num} * (size_u + size_v - least({{0}}_u, {{0}}_v))"
        return both.where(F.expr(f"{self.den} * least(size_u, size_v) >= {self.num} * greatest(size_u, size_v)")).where(
            F.expr(fits.format("common"))
        ).where(within_reach("signature_u", "signature_v")).select("u", "v")

    def texts_of(self, wanted: DataFrame) -> DataFrame:
        """rep and text of the given representatives (rep, distinct), by the id and the text of the first row of each."""
        named = self.reps.join(wanted, "rep", "left_semi").select("rep", F.col("first.doc_id").alias("doc_id"), F.col("first.text_key").alias("text_key"))
        return self.scratch.save(self.docs.join(named, ["doc_id", "text_key"]).select("rep", "text"), "texts")

    def confirm(self, pairs: DataFrame, texts: DataFrame) -> DataFrame:
        both = pairs.join(texts.select(F.col("rep").alias("u"), F.col("text").alias("text_u")), "u").join(
            texts.select(F.col("rep").alias("v"), F.col("text").alias("text_v")), "v"
        )
        out = both.mapInArrow(verify_batches(self.ngram, self.num, self.den), "u long, v long")
        return self.scratch.save(out, "confirmed")

    def components(self) -> DataFrame:
        return self.scratch.save(connected_components(self.links, self.scratch), "components")

    def labelled(self, filed: DataFrame, comp: DataFrame) -> DataFrame:
        """Filed rows with their component, for the keys whose members are not yet all in one."""
        rows = filed.join(comp.withColumnRenamed("id", "rep"), "rep", "left").withColumn(
            "comp", F.coalesce("component", "rep")
        ).drop("component")
        sizes = rows.groupBy("key", "comp").agg(F.count("*").alias("n_comp"))
        open_keys = sizes.groupBy("key").agg(
            F.count("*").alias("n_comps"), F.max(F.struct("n_comp", "comp")).alias("largest"), F.sum("n_comp").alias("n_key")
        ).where("n_comps > 1").select("key", F.col("largest.comp").alias("major"), "n_key")
        return self.scratch.save(rows.join(open_keys, "key"), "open")

    def compared(self, rows: DataFrame, spanning: bool) -> DataFrame:
        units = in_units(rows.join(self.signed, "rep"), "key", "n_key", BLOCK)
        units = units.select("key", "low", "high", "rep", "comp", "size", "common", "signature")
        return units.mapInArrow(block_batches(self.num, self.den, spanning), "u long, v long" if spanning else "rep long").distinct()

    def exact(self, rows: DataFrame, comp: DataFrame, texts: DataFrame) -> DataFrame:
        """Links between different components, within the clusters that allowed pairs connect."""
        clusters = connected_components(self.compared(rows, spanning=True), self.scratch).select(F.col("id").alias("rep"), F.col("component").alias("cluster"))
        clusters = self.scratch.save(clusters, "clusters")
        members = clusters.join(clusters.groupBy("cluster").agg(F.count("*").alias("n_cluster")), "cluster")
        members = members.join(comp.withColumnRenamed("id", "rep"), "rep", "left").withColumn("comp", F.coalesce("component", "rep"))
        members = members.join(texts, "rep")
        units = in_units(members, "cluster", "n_cluster", SET_BLOCK).select("cluster", "low", "high", "rep", "comp", "text")
        return self.scratch.save(units.mapInArrow(exact_batches(self.ngram, self.num, self.den), "u long, v long"), "exact")

    def run(self, sets: DataFrame, by_row: bool) -> DataFrame:
        """hi, lo, n of each class of equal sets and `first`, the lowest (doc_id, text_key) of its component."""
        s = self.scratch
        classes = sets.where("n > 0 and doc_id is not null").groupBy("hi", "lo", "n").agg(
            F.min(F.struct("doc_id", "text_key")).alias("first"), F.first("signature").alias("signature")
        ).withColumn("rep", F.col("first.doc_id"))
        self.reps = reps = s.save(distinct_nodes(s.save(classes, "classes"), s, ["hi", "lo", "n"]), "representatives")
        filed = reps.select("rep", F.explode(F.expr(keys_of("signature"))).alias("key"))
        shared = filed.groupBy("key").agg(F.min("rep").alias("low"), F.max("rep").alias("high")).where("low < high")
        filed = s.save(filed.join(shared.select("key", "low"), "key"), "filed")
        s.tidy()
        # every set could yet be wholly shared
        self.signed = reps.select("rep", F.col("n").alias("size"), F.col("n").alias("common"), "signature")
        first = filed.where("rep <> low").select(F.col("rep").alias("u"), F.col("low").alias("v")).distinct()
        first = s.save(self.reachable(first).groupBy("u").agg(F.min("v").alias("v")), "first")
        pool = self.texts_of(filed.select("rep").distinct())  # the only time that texts are fetched
        self.links = self.confirm(first, pool)
        if not by_row:
            self.links = self.links.unionByName(self.same_id(sets))
        comp = self.components()
        s.tidy()
        filed = filed.drop("low")
        near = s.save(self.compared(self.labelled(filed, comp), spanning=False), "candidates")
        texts = s.save(pool.join(near, "rep", "left_semi"), "texts")
        s.drop(pool)
        filed = s.save(filed.join(near, "rep", "left_semi"), "filed")
        single = texts.mapInArrow(shingle_batches(self.ngram), "rep long, shingle long").groupBy("shingle").agg(
            F.min("rep").alias("rep"), F.max("rep").alias("last")
        ).where("rep = last").groupBy("rep").agg(F.count("*").alias("private"))
        self.signed = s.save(reps.join(near, "rep", "left_semi").join(single, "rep", "left").select(
            "rep", F.col("n").alias("size"), (F.col("n") - F.coalesce("private", F.lit(0))).alias("common"), "signature"
        ), "signed")
        s.tidy()
        for turn in range(STAR_ROUNDS + 1):
            rows = self.labelled(filed, comp)
            if rows.isEmpty():
                break
            if turn == STAR_ROUNDS:
                more = self.exact(rows, comp, texts)
            else:  # the centre is the member with the least share of its own
                sized = rows.join(self.signed.select("rep", "size", "common"), "rep")
                centre = sized.groupBy("key").agg(F.min_by(F.struct("rep", "comp"), F.struct((F.col("size") - F.col("common")) / F.col("size"), "rep")).alias("c"))
                pairs = rows.join(centre, "key").where("comp <> c.comp").select(F.col("rep").alias("u"), F.col("c.rep").alias("v")).distinct()
                more = self.confirm(self.reachable(pairs), texts)
            self.links = self.links.unionByName(more)
            comp = self.components()
            s.drop(rows)
        owned = reps.select("hi", "lo", "n", "rep", "first").join(comp.withColumnRenamed("id", "rep"), "rep", "left")
        owned = s.save(owned.withColumn("component", F.coalesce("component", "rep")), "owned")
        lowest = owned.groupBy("component").agg(F.min("first").alias("lowest"))
        return owned.join(lowest, "component").select("hi", "lo", "n", F.col("lowest").alias("first"))

    def same_id(self, sets: DataFrame) -> DataFrame:
        """Links between the classes of one doc_id, for rows that repeat it with different sets."""
        own = sets.where("n > 0 and doc_id is not null").select("doc_id", "hi", "lo", "n")
        key = F.struct("hi", "lo", "n")
        several = self.scratch.save(own.groupBy("doc_id").agg(F.min(key).alias("a"), F.max(key).alias("b")).where("a <> b").select("doc_id"), "several")
        rows = own.join(several, "doc_id").distinct().join(self.reps.select("hi", "lo", "n", "rep"), ["hi", "lo", "n"])
        low = rows.groupBy("doc_id").agg(F.min("rep").alias("v"))
        return self.scratch.save(rows.join(low, "doc_id").where("rep <> v").select(F.col("rep").alias("u"), "v").distinct(), "same-id")


def near_duplicates(docs: DataFrame, ngram: int = 5, num: int = 4, den: int = 5, by_row: bool = False) -> DataFrame:
    """Classes of documents linked by a shingle Jaccard similarity of at least num/den.

    Takes doc_id and text (other columns are ignored) and gives a row per input row: doc_id, text_key (a hash of the
    text), n_shingles, component_id (the smallest doc_id reachable over links, itself included) and kept.
    Null or wordless texts have no shingles and link with nothing; a text shorter than the shingle is one shingle.
    A null doc_id links with nothing, has a null component and is kept.  An empty table gives an empty result.

    Rows that repeat a doc_id count as one node, so their texts are linked, and kept is doc_id = component_id.  With
    `by_row` they are documents of their own: kept are the rows with the lowest doc_id and, of that, the lowest text_key.
    """
    scratch = Scratch(docs.sparkSession, "minhash")
    docs = fit_columns(docs, {"doc_id": "long", "text": "string"}).withColumn("text_key", F.xxhash64("text"))
    sets = scratch.save(
        docs.mapInArrow(signature_batches(ngram), "doc_id long, text_key long, n long, hi long, lo long, signature array<long>"), "signatures"
    )
    classes = _Finder(docs, scratch, ngram, num, den).run(sets, by_row)
    out = sets.select("doc_id", "text_key", "hi", "lo", "n").join(classes, ["hi", "lo", "n"], "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("first.doc_id", "doc_id"))
    lowest = (F.col("text_key") == F.col("first.text_key")) if by_row else F.lit(True)
    return out.select(
        "doc_id", "text_key", F.col("n").alias("n_shingles"), component.alias("component_id"),
        F.coalesce((F.col("doc_id") == component) & F.coalesce(lowest, F.lit(True)), F.lit(True)).alias("kept"),
    )


def op10_near_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "documents"), ngram=3, num=85, den=100).drop("text_key")


#: Whole shingle sets as strings, all pairs that share a shingle, and reachability along the links.
ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[ 	

]+'), lambda x: x <> '') AS ws FROM documents
), s AS MATERIALIZED (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(ws) >= 3 THEN list_transform(range(1, len(ws) - 1), lambda i: ws[i] || ' ' || ws[i + 1] || ' ' || ws[i + 2])
    WHEN len(ws) > 0 THEN [array_to_string(ws, ' ')] ELSE [] END) AS sh FROM w
), n AS MATERIALIZED (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id), together AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b ON a.sh = b.sh AND a.doc_id < b.doc_id GROUP BY ALL
), p AS (
  SELECT a, b FROM together JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 85 * (x.n + y.n - k)
), l AS MATERIALIZED (SELECT a, b FROM p UNION ALL SELECT b, a FROM p), r AS (
  SELECT a, b FROM l UNION SELECT r.a, l.b FROM r JOIN l ON l.a = r.b
), c AS (SELECT a, min(b) AS low FROM r GROUP BY a)
SELECT w.doc_id, CAST(coalesce(n.n, 0) AS BIGINT) AS n_shingles, CAST(least(w.doc_id, coalesce(low, w.doc_id)) AS BIGINT) AS component_id, w.doc_id <= coalesce(low, w.doc_id) AS kept
FROM w LEFT JOIN n ON n.doc_id = w.doc_id LEFT JOIN c ON c.a = w.doc_id
"""

QUERIES = {"op10_near_documents": op10_near_documents}
ORACLES = {"op10_near_documents": ORACLE}
