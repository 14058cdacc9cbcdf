import random

import numpy as np
from cubemix.llm import near_dup as N
from cubemix.llm import shingles as S
from cubemix.llm.components import connected


def shingle_set(text):
    words = (text or "").encode().lower().split()
    if len(words) >= 5:
        return {tuple(words[i : i + 5]) for i in range(len(words) - 4)}
    return {tuple(words)} if words else set()


def brute(rows):
    sets = [shingle_set(t) for _, t in rows]
    parent = list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    where = {}
    shared = {}
    for i, s in enumerate(sets):
        for x in s:
            for j in where.setdefault(x, []):
                shared[j, i] = shared.get((j, i), 0) + 1
            where[x].append(i)
    for (i, j), n in shared.items():
        if 100 * n >= 85 * (len(sets[i]) + len(sets[j]) - n):
            parent[find(i)] = find(j)
    least = {}
    for i, (k, _) in enumerate(rows):
        r = find(i)
        least[r] = min(least.get(r, k), k)
    return {k: (len(sets[i]), least[find(i)] if sets[i] else k) for i, (k, _) in enumerate(rows)}


def chains(seed=7):
    """Families of copies with few changed words, chains of neighbours, copies and odd texts."""
    rng = random.Random(seed)
    vocab = [f"w{i}" for i in range(3000)]
    rows, k = [], 100
    for family in range(6):
        words = [rng.choice(vocab) for _ in range(rng.choice([40, 120, 300]))]
        for _ in range(12):
            words = list(words)
            if rng.random() < 0.8:
                words[rng.randrange(len(words))] = rng.choice(vocab)
            rows.append((k, " ".join(words)))
            k += 3
    rows += [(1, None), (2, ""), (3, " \t\n"), (4, "few words"), (5, "FEW\nwords"), (6, "few other"), (9, "a b c d e")]
    rows += [(10, "a b c d"), (11, "é ü a b c d"), (12, "É ü a b c d"), (13, "x\x0by\x0cz a\tb c d")]
    rows += [(20000 + i, rows[0][1].upper()) for i in range(40)]
    rng.shuffle(rows)
    return rows


def test_groups_equal_brute_force(spark):
    rows = chains()
    got = {r.doc_id: r for r in N.groups(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    want = brute(rows)
    assert len(got) == len(rows)
    for k, (n, c) in want.items():
        assert (got[k].n_shingles, got[k].component_id, got[k].kept) == (n, c, k == c), k


def test_whole_table_equals_brute_force(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    want = brute(rows)
    for r in N.op3_near_dup(spark, sf).collect():
        assert (r.n_shingles, r.component_id) == want[r.doc_id]


def test_signature_estimates_similarity_with_less_variance():
    rng = np.random.default_rng(1)
    err, n = [], 40
    for _ in range(300):
        a = rng.integers(0, 2**63, n, dtype=np.uint64)
        b = np.concatenate([a[: n // 2], rng.integers(0, 2**63, n // 2, dtype=np.uint64)])
        sig = N.signatures([np.unique(a), np.unique(b)])
        err.append((sig[0] == sig[1]).mean() - 1 / 3)
    assert abs(np.mean(err)) < 0.01
    assert np.std(err) < np.sqrt(2 / 9 / N.REGISTERS)  # independent hashes


def test_null_ids_repeated_rows_and_empty(spark):
    rows = [(1, "a b c d e f"), (1, "a b c d e f"), (2, "a b c d e f"), (None, "a b c d e f")]
    frame = spark.createDataFrame(rows, "doc_id long, text string").selectExpr("*", "1 as node", "2 as digest")
    got = sorted((r.doc_id or -1, r.component_id, r.kept) for r in N.groups(frame).collect())
    assert got == [(-1, None, True), (1, 1, True), (1, 1, True), (2, 1, False)]
    assert N.keep_one(frame).count() == 3 and N.keep_one(frame).columns == frame.columns
    assert N.groups(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_components(spark):
    rng = random.Random(2)
    links = [(i, i + 1) for i in range(0, 40)] + [(rng.randrange(100, 160), rng.randrange(100, 160)) for _ in range(50)]
    parent = {x: x for e in links for x in e}

    def find(x):
        return x if parent[x] == x else find(parent[x])

    for a, b in links:
        parent[max(find(a), find(b))] = min(find(a), find(b))
    got = {r.id: r.root for r in connected(spark.createDataFrame(links, "a long, b long")).collect()}
    assert all(got.get(x, x) == find(x) for x in parent)


def test_word_hashes_split_as_bytes_split():
    texts = ["a  b\tc\x0b\x0cd\r\ne", "", "x\x1cy z"]
    sets = S.shingle_sets(texts)
    assert [len(s) for s in sets] == [1, 0, 1]


def test_rows_that_share_an_id_are_not_lost_with_one_another(spark):
    long = " ".join(f"w{i}" for i in range(40))
    rows = [(1, long, 5), (2, long, 5), (2, "a text of its own with six words", 5), (3, long, 5)]
    frame = spark.createDataFrame(rows, "doc_id long, text string, __lost int")
    kept = N.keep_one(frame).collect()
    assert sorted((r.doc_id, r.text) for r in kept) == sorted(r[:2] for r in rows[:3]) and all(r["__lost"] == 5 for r in kept)
