import random
import re
from collections import Counter

import duckdb
import numpy as np
from answergraph.llm.embedding_dedup import near_vectors
from answergraph.llm.line_dedup import drop_repeated_lines, oracle, line_verdicts
from answergraph.llm.quality import chi_square_cdf, chi_square_quantile, judged
from answergraph.llm.toxicity import score_toxicity

SF = "/root/testdata/sf0.001"


def test_quality_counts_and_verdicts(spark):
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    odd = spark.createDataFrame([(None, None, None, None), (-1, "", "en", "s"), (-2, "a b c a b c\n\nx\nx", None, "s"), (-3, " \té #$ é", "de", None)], "doc_id long, text string, lang string, source string")
    rows = docs.select("doc_id", "text", "lang", "source").unionByName(odd)
    texts = {r.doc_id: r.text or "" for r in rows.collect()}
    for r in judged(rows).collect():
        text = texts[r.doc_id]
        w = text.encode().split()
        c = Counter(zip(w, w[1:], w[2:]))
        covered = {j for i in range(len(w) - 2) if c[w[i], w[i + 1], w[i + 2]] > 1 for j in (i, i + 1, i + 2)}
        lines = [x for x in text.split("\n") if x.encode().split()]
        want = (len(w), len(re.sub(r"[ \t-\r]", "", text)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered))
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (len(w) < 50 or 2 * len(covered) > len(w)) and not (r.base_failed and r.kept)
    labels = {r.doc_id: r.quality for r in spark.read.parquet(f"{SF}/labels.parquet").collect()}
    good = [r for r in judged(docs).collect() if labels.get(r.doc_id) is not None and not r.base_failed]
    assert all(r.kept == (labels[r.doc_id] == 1) for r in good)
    assert judged(docs.limit(0)).count() == 0
    assert abs(chi_square_cdf(chi_square_quantile(0.9, 5), 5) - 0.9) < 1e-9 and abs(chi_square_quantile(0.95, 5) - 11.0705) < 1e-3


def test_lines(spark):
    rng = random.Random(2)
    words = [f"w{i}" for i in range(12)]
    rows = []
    for i in range(60):
        lines = []
        for _ in range(4):
            line = [rng.choice(words[:4]) for _ in range(rng.randint(0, 9))]
            lines.append(rng.choice(["", " ", "\t"]) + rng.choice([" ", "  "]).join(line))
        rows.append((i, "\n".join(lines)))
    documents = spark.createDataFrame(rows, "doc_id long, text string")
    con = duckdb.connect()
    con.register("documents", documents.toPandas())
    for least in (1, 2, 5):
        want = sorted(con.execute(oracle(least)).fetchall(), key=str)
        got = sorted((tuple(r) for r in line_verdicts(documents, least).select("doc_id", "line_no", "n_words", "duplicate", "kept").collect()), key=str)
        names = [c[0] for c in con.execute(oracle(least)).description]
        assert names == ["doc_id", "line_no", "n_words", "duplicate", "kept"] and got == want
    odd = spark.createDataFrame([(None, "a b\nc", "x"), (1, None, "y"), (2, "a b\nc d", "z"), (2, "a b\nc d", "z")], "doc_id long, text string, flags string")
    out = sorted((r.doc_id or 0, r.text, r.flags) for r in drop_repeated_lines(odd).collect())
    assert out == [(0, "c", "x"), (1, None, "y"), (2, "a b\nc d", "z"), (2, "a b\nc d", "z")]
    assert line_verdicts(odd.limit(0)).count() == 0


def brute_links(rows, threshold=0.98):
    """n_links and component_id of each row by all pairs."""
    usable = [k for k, (i, v, label) in enumerate(rows) if i is not None and label is not None and v and None not in v and np.all(np.isfinite(v)) and np.any(np.array(v))]
    links, comp = [0] * len(rows), list(range(len(rows)))

    def find(k):
        while comp[k] != k:
            k = comp[k]
        return k

    for n, k in enumerate(usable):
        for m in usable[n + 1:]:
            (_, a, la), (_, b, lb) = rows[k], rows[m]
            if la == lb and len(a) == len(b):
                a, b = np.array(a, dtype=float), np.array(b, dtype=float)
                if a @ b / np.sqrt((a @ a) * (b @ b)) >= threshold:
                    links[k] += 1
                    links[m] += 1
                    comp[find(m)] = find(k)
    low = {}
    for k in range(len(rows)):
        if rows[k][0] is not None:
            low[find(k)] = min(low.get(find(k), rows[k][0]), rows[k][0])
    return [(rows[k][0], links[k], low.get(find(k))) for k in range(len(rows))]


def test_vectors(spark):
    rng = np.random.default_rng(4)
    base = rng.normal(size=(40, 16))
    rows = []
    for i in range(200):
        v = base[rng.integers(40)] + rng.normal(scale=0.05, size=16)
        rows.append((i, [float(x) for x in v], int(rng.integers(2))))
    rows += [(300, rows[0][1], rows[0][2]), (301, [0.0] * 16, 1), (302, None, 1), (303, [float("nan")] * 16, 1), (304, rows[1][1], None), (305, [1.0, None], 1), (None, rows[2][1], 1)]
    # rows that repeat an id: with the same vector, with another one, and under another label
    rows += [(7, rows[7][1], rows[7][2]), (8, rows[150][1], rows[150][2]), (9, rows[9][1], 5), (400, rows[9][1], 5), (8, rows[150][1], 6), (401, rows[150][1], 6)]
    key = lambda r: (r[0] is None, r)
    for options in ({}, {"all_pairs": 20}):
        got = near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int").repartition(3), **options).collect()
        assert sorted(((r.vec_id, r.n_links, r.component_id) for r in got), key=key) == sorted(brute_links(rows), key=key)
        assert all(r.kept == (r.vec_id is None or r.vec_id == r.component_id) for r in got)
    assert near_vectors(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).count() == 0


def test_given_vectors(spark):
    table = spark.read.parquet(f"{SF}/embeddings.parquet")
    rows = [(r.vec_id, r.embedding, r.label) for r in table.collect()]
    assert sorted((r.vec_id, r.n_links, r.component_id) for r in near_vectors(table).collect()) == sorted(brute_links(rows))


def test_blocks_of_a_dense_component(spark, monkeypatch):
    """Counts in several blocks, some of them grown, equal all pairs."""
    from answergraph.llm import embedding_dedup

    monkeypatch.setattr(embedding_dedup, "BLOCK", 8)
    monkeypatch.setattr(embedding_dedup, "MOST", 3)
    rng = np.random.default_rng(6)
    centre = rng.normal(size=8)
    rows = [(i, [float(x) for x in centre + rng.normal(scale=0.12, size=8)], 1) for i in range(90)]
    got = near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()
    assert sorted((r.vec_id, r.n_links, r.component_id) for r in got) == sorted(brute_links(rows))


def dense(n, pairs, cosine=0.9, size=64, seed=5):
    """n vectors of one label with that mean cosine, and planted pairs at cosine 0.983."""
    rng = np.random.default_rng(seed)
    x = rng.normal(size=(n, size)) / np.sqrt(size)
    x = np.sqrt(1 - cosine) * x + np.sqrt(cosine) * np.eye(size)[0]
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    off = rng.normal(size=(pairs, size))
    off -= (off * x[:pairs]).sum(1, keepdims=True) * x[:pairs]
    off /= np.linalg.norm(off, axis=1, keepdims=True)
    return np.concatenate([x, 0.983 * x[:pairs] + np.sqrt(1 - 0.983**2) * off])


def test_dense_label(spark):
    import pandas as pd

    x = dense(12000, 300)
    table = pd.DataFrame({"vec_id": range(len(x)), "embedding": x.tolist(), "label": 1})
    docs = spark.createDataFrame(table, "vec_id long, embedding array<double>, label int")
    for options, least in (({}, 300), ({"all_pairs": 1000}, 297)):
        got = {r.vec_id: r for r in near_vectors(docs, **options).collect()}
        found = sum(got[12000 + i].component_id == got[i].component_id for i in range(300))
        assert found >= least, (options, found)


def test_toxicity_learns_and_scores_all(spark):
    rng = random.Random(1)
    rows, labels = [], []
    for i in range(900):
        words = [f"{rng.choice('bcdfg')}{rng.choice('aeiou')}{rng.randint(0, 60)}" for _ in range(rng.randint(5, 60))]
        bad = i % 3 == 0
        if bad:
            words[rng.randrange(len(words))] = "vile" + rng.choice(["", "ness", "st", "ly"])
        rows.append((i, " ".join(words), "en" if i % 2 else "de"))
        labels.append((i, int(bad)))
    rows += [(5000, None, None), (5001, "", "en"), (5001, "", "en")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string")
    out = score_toxicity(docs, spark.createDataFrame(labels, "doc_id long, toxic int")).collect()
    assert len(out) == 903 and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.5) for r in out)
    truth = dict(labels)
    held = [r for r in out if r.held_out and r.doc_id in truth]
    assert np.mean([r.predicted == truth[r.doc_id] for r in held]) > 0.95
    assert score_toxicity(docs.limit(0), spark.createDataFrame(labels[:4], "doc_id long, toxic int")).count() == 0


def test_scores_do_not_depend_on_the_batch():
    """Alone, in any batch, and by a plain forward pass, a text's score is the same."""
    from answergraph.llm.toxicity import WIDTHS, ConvText, Featurizer

    net, featurize, rng = ConvText(), Featurizer(), random.Random(2)
    texts = ["", "a", "bad"] + [" ".join(rng.choice(["vile", "good", "x", "zebra", "and"]) for _ in range(rng.randint(1, 40))) for _ in range(60)]
    rows = [featurize(t) for t in texts]

    def naive(words):
        x = [sum(net.table[i].astype(float) for i in w) for w in words] + [np.zeros(net.table.shape[1])] * 3
        tops = []
        for k, w, b in zip(WIDTHS, net.conv, net.bias):
            tops += np.maximum(np.max([sum(x[i + j] @ w[j].astype(float) for j in range(k)) + b for i in range(len(x) - k + 1)], axis=0), 0).tolist()
        return 1 / (1 + np.exp(-(np.array(tops) @ net.out + float(net.const) - net.shift)))

    together = net.scores(rows)
    assert np.allclose(together, [net.scores([r])[0] for r in rows], atol=1e-12, rtol=0)
    assert np.allclose(net.scores(rows[::-1])[::-1], together, atol=1e-12, rtol=0)
    assert np.allclose(together, [naive(r) for r in rows], atol=1e-6)


def test_distances_equal_numpy(spark):
    """Concentration steps from both starts and the choice by determinant, recomputed in numpy."""
    from answergraph.llm.quality import CORE, CUT, FEATURES, STEPS

    rng = random.Random(9)
    rows = []
    for i in range(260):
        words = [f"w{rng.randint(0, 4000)}" + "x" * rng.randint(0, 4) for _ in range(rng.randint(60, 200))]
        if i % 9 == 0:
            words = words + ["#$#"] * rng.randint(5, 30)
        rows.append((i, "\n".join(" ".join(words[k:k + 12]) for k in range(0, len(words), 12)) + ("\nsame line here" * rng.randint(0, 3)), "en", "s"))
    got = {r.doc_id: r for r in judged(spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")).collect()}
    stats = []
    for i, text, *_ in rows:
        r, lines = got[i], [x for x in text.split("\n") if x.split()]
        stats.append([np.log(r.n_words), r.word_chars / r.n_words, np.sqrt(r.n_symbols / r.n_words), np.sqrt(r.n_dup_lines / len(lines)), np.sqrt(r.n_repeat_words / r.n_words)])
    x, floor = np.array(stats), np.diag([f**2 for _, f in FEATURES.values()])
    assert not any(r.base_failed for r in got.values())
    cut = lambda a, p: np.sort(a)[int(np.ceil(p * len(a))) - 1]
    quart = np.array([(cut(c, 0.75) - cut(c, 0.25)) / 1.349 for c in x.T])
    starts = [(np.array([cut(c, 0.5) for c in x.T]), np.diag(quart**2) + floor), (x.mean(0), np.cov(x.T, bias=True) + floor)]
    grow, ends = CORE / chi_square_cdf(chi_square_quantile(CORE, 5), 7), []
    for centre, scatter in starts:
        for _ in range(STEPS):
            d = np.einsum("ij,jk,ik->i", x - centre, np.linalg.inv(scatter), x - centre)
            bins = np.floor(50 * np.log(1 + d)).astype(int)
            core = x[bins <= np.sort(bins)[int(np.ceil(CORE * len(x))) - 1]]
            centre, scatter = core.mean(0), grow * np.cov(core.T, bias=True) + floor
        ends.append((np.linalg.slogdet(scatter)[1], centre, scatter))
    _, centre, scatter = min(ends, key=lambda e: e[0])
    want = np.sqrt(np.einsum("ij,jk,ik->i", x - centre, np.linalg.inv(scatter), x - centre))
    assert np.allclose([got[r[0]].distance for r in rows], want, rtol=1e-6)
    limit = np.sqrt(chi_square_quantile(CUT, 5))
    assert [got[r[0]].kept for r in rows] == (want <= limit).tolist()


def test_near_vectors_do_not_switch_by_size(spark, monkeypatch):
    """A label of more than 65,536 vectors is compared pair by pair too: no pass is planned unless a caller asks for it."""
    from answergraph.llm import embedding_dedup as E

    def never(*_):
        raise AssertionError("passes")

    monkeypatch.setattr(E, "dense_passes", never)
    monkeypatch.setattr(E, "ALL_PAIRS", 2, raising=False)
    rows = [(i, [1.0, i / 1000.0], 1) for i in range(6)]
    got = {r.vec_id: r for r in E.near_vectors(spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")).collect()}
    assert all(r.n_links == 5 and r.component_id == 0 for r in got.values()) and len(got) == 6
