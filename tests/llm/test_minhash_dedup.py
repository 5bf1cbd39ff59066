import random

from answergraph.llm.minhash_dedup import near_duplicates
from pyspark.sql import functions as F


def shingle_set(text, n):
    words = (text or "").encode().lower().split()
    return {tuple(words[i:i + n]) for i in range(len(words) - n + 1)} if len(words) >= n else ({tuple(words)} if words else set())


def brute(rows, n, num, den):
    sets = {i: shingle_set(t, n) for i, t in rows}
    parent = {i: i for i in sets}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    ids = sorted(sets)
    for k, a in enumerate(ids):
        for b in ids[k + 1:]:
            both = len(sets[a] & sets[b])
            if both and den * both >= num * (len(sets[a]) + len(sets[b]) - both):
                x, y = find(a), find(b)
                parent[max(x, y)] = min(x, y)
    return {i: (len(sets[i]), find(i)) for i in ids}


def test_equals_brute_force(spark):
    rng = random.Random(5)
    words = [f"w{i}" for i in range(300)]
    rows = []
    for i in range(40):
        rows.append([rng.choice(words) for _ in range(rng.randint(1, 120))])
    base = [rng.choice(words) for _ in range(150)]
    for _ in range(80):  # a large group whose members are copies of a base or of one another
        copy = list(rng.choice([base, rows[-1]]))
        for _ in range(rng.randint(0, 6)):
            copy[rng.randrange(len(copy))] = rng.choice(words)
        rows.append(copy)
    rows = [(i, " ".join(r)) for i, r in enumerate(rows)] + [(900, ""), (901, None), (902, "One"), (903, "one"), (904, "a b"), (905, "A\tb")]
    got = near_duplicates(spark.createDataFrame(rows, "doc_id long, text string").repartition(7), 3, 85, 100).collect()
    want = brute(rows, 3, 85, 100)
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == want
    assert all(r.kept == (r.doc_id == r.component_id) for r in got)


def test_odd_rows(spark):
    df = spark.createDataFrame(
        [(None, "x y z", "k"), (None, "x y z", "k"), (4, "x y z", None), (4, "x y z", None), (7, "x y z", "q")], "doc_id long, text string, component_id string"
    )
    got = sorted((r.doc_id or -1, r.component_id, r.kept) for r in near_duplicates(df, 3, 85, 100).collect())
    assert got == [(-1, None, True), (-1, None, True), (4, 4, True), (4, 4, True), (7, 4, False)]
    assert near_duplicates(df.limit(0), 3, 85, 100).count() == 0
    assert near_duplicates(df.select(F.col("doc_id"))).count() == 5


def test_repeated_ids(spark):
    a, b = "one two three four", "five six seven eight"
    df = spark.createDataFrame([(5, a), (5, b), (3, b), (7, a), (9, "nine ten eleven"), (9, "nine ten eleven")], "doc_id long, text string").repartition(3)
    got = sorted((r.doc_id, r.component_id, r.kept) for r in near_duplicates(df, 3, 85, 100).collect())
    assert got == [(3, 3, True), (5, 3, False), (5, 3, False), (7, 3, False), (9, 9, True), (9, 9, True)]
    rows = sorted((r.doc_id, r.component_id, r.kept) for r in near_duplicates(df, 3, 85, 100, by_row=True).collect())
    assert rows == [(3, 3, True), (5, 3, False), (5, 5, True), (7, 5, False), (9, 9, True), (9, 9, True)]


def test_repeated_ids_equal_brute_force(spark):
    """Ids that repeat with other texts, against a union-find over rows."""
    rng = random.Random(8)
    words = [f"w{i}" for i in range(60)]
    base = [[rng.choice(words) for _ in range(80)] for _ in range(6)]
    rows = []
    for i in range(60):
        copy = list(rng.choice(base))
        for _ in range(rng.randint(0, 3)):
            copy[rng.randrange(len(copy))] = rng.choice(words)
        rows.append((i % 40, " ".join(copy)))
    groups = brute(list(enumerate(t for _, t in rows)), 3, 85, 100)
    low = {}
    for k, (_, root) in groups.items():
        low[root] = min(low.get(root, rows[k][0]), rows[k][0])
    frame = spark.createDataFrame(rows, "doc_id long, text string").repartition(4)
    got = sorted((r.doc_id, r.component_id) for r in near_duplicates(frame, 3, 85, 100, by_row=True).collect())
    assert got == sorted((rows[k][0], low[root]) for k, (_, root) in groups.items())
