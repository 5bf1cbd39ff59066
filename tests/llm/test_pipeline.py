import zlib

import corpus_pipeline
import numpy as np
from answergraph.llm.pii import Surrogates, find

from test_minhash_dedup import brute
from test_packing_and_shards import ids_of

SF = "/root/testdata/sf0.001"


def test_stages_against_brute_force(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    columns, outs = docs.columns, []
    for name, stage in corpus_pipeline.STAGES:
        docs = stage(spark, docs, SF)
        outs.append(docs)
        if name != corpus_pipeline.STAGES[-1][0]:
            assert docs.columns == columns
    quality, lines, near, pii, packed = ([r.asDict() for r in out.collect()] for out in outs)
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    assert quality and all(labels.get(r["doc_id"], 1) == 1 for r in quality)
    assert len(lines) == len(quality) and all(r["n_chars"] == len(r["text"]) for r in lines)
    groups = brute([(r["doc_id"], r["text"]) for r in lines], 5, 4, 5)
    assert {r["doc_id"] for r in near} == {i for i, (_, rep) in groups.items() if i == rep}
    before, make = {r["doc_id"]: r["text"] for r in near}, Surrogates("surrogates")
    for r in pii:
        assert not {e[3] for e in find(before[r["doc_id"]], make) if e[2] == "email"} & set(r["text"].lower().split())
    total = sum(p["length"] for p in packed)
    assert total == sum(len(ids_of(r["text"])) for r in pii)
    whole = {p["doc_id"]: p for p in packed if p["piece"] == 0 and p["length"] < 2048}
    for r in pii[:40]:
        if (p := whole.get(r["doc_id"])) and p["length"] == len(ids := ids_of(r["text"])):
            assert p["ids_crc32"] == zlib.crc32(np.array(ids, dtype="<u4").tobytes())
    assert len({p["sequence_id"] for p in packed}) <= -(-total // 2048) + 2


def test_run(spark):
    assert len(corpus_pipeline.STAGES) == 5 and corpus_pipeline.run(spark, SF).columns[:2] == ["doc_id", "piece"]


WIDE = "doc_id long, text string, lang string, source string, n_chars long, _entities string, row string, kept int, flags string, component_id int, _id int"
LONG = "alpha beta gamma delta epsilon zeta eta theta iota kappa lambda mu nu xi omicron pi rho sigma tau upsilon phi chi psi omega"


def words(seed, n=90):
    import random

    rng = random.Random(seed)
    return " ".join(rng.choice(LONG.split()) + str(rng.randint(0, 999)) for _ in range(n))


def test_odd_tables(spark):
    """Null and repeated ids, nulls in all columns, empty and long texts, clashing columns, an empty table."""
    same = words(1)
    rows = [(i, words(100 + i), "en", "s") for i in range(8)]
    rows += [(20, same, "en", "s"), (20, words(2), "en", "s"), (21, same + " more", "en", "s"), (20, same, "en", "s"), (None, words(3), None, None), (None, None, None, None), (30, "", "en", None), (31, words(4, 9000), "en", "s")]
    docs = spark.createDataFrame([(i, t, a, b, len(t or ""), "e", "r", 1, "f", 7, 8) for i, t, a, b in rows], WIDE)
    for kind, table in (("full", docs), ("empty", docs.limit(0))):
        for name, stage in corpus_pipeline.STAGES[:-1]:
            out = stage(spark, table, SF)
            assert out.columns == docs.columns, name
            got = out.collect()
            assert (len(got) > 0) == (kind == "full")
            assert all((r["_entities"], r["row"], r["kept"], r["flags"], r["component_id"], r["_id"]) == ("e", "r", 1, "f", 7, 8) for r in got)
        assert (corpus_pipeline.packing(spark, table, SF).count() > 0) == (kind == "full")


def test_near_copies_by_id_and_text(spark):
    a, b = words(5), words(6)
    rows = [(5, a), (5, b), (3, b + " x"), (7, a + " y"), (9, words(7)), (9, words(7)), (None, a), (4, None), (4, "")]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    got = sorted(((r.doc_id, r.text) for r in corpus_pipeline.near_copies(spark, docs, SF).collect()), key=str)
    assert got == sorted([(5, a), (3, b + " x"), (9, words(7)), (None, a), (4, None), (4, "")], key=str)
