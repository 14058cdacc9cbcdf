import random
import zlib

import numpy as np
from cubemix.llm import toxicity as X


def test_label_model_finds_accuracies_and_copies():
    rng = np.random.default_rng(0)
    y = rng.random(4000) < 0.2
    hit, false = [0.9, 0.7, 0.6, 0.8], [0.02, 0.05, 0.1, 0.03]
    votes = np.column_stack([np.where(y, rng.random(4000) < h, rng.random(4000) < f) for h, f in zip(hit, false)])
    votes = np.column_stack([votes, votes[:, 2], votes[:, 2]]).astype(float)  # two copies of a weak voter
    post, rate, corr, prior = X.label_model(votes)
    assert abs(prior[1] - 0.2) < 0.03
    assert np.allclose(rate[1][:2], hit[:2], atol=0.08) and np.allclose(rate[0][:2], false[:2], atol=0.03)
    assert corr[2, 4] > 0.95 and abs(corr[0, 1]) < 0.3
    assert ((post > 0.5) == y).mean() > 0.95


def test_votes_may_be_missing():
    votes = np.array([[1.0, np.nan], [0.0, np.nan], [np.nan, 1.0], [0.0, 0.0]] * 20)
    post, *_ = X.label_model(votes)
    assert np.isfinite(post).all() and post[0] > post[1]


def planted(n=600, seed=4):
    rng = random.Random(seed)
    calm = [f"word{i}x" for i in range(300)]
    calm = ["".join(rng.choice("abcdefghij") for _ in range(6)) for _ in calm]
    bad = ["zorkel", "blivvet", "grumph"]
    docs, labels = [], []
    for k in range(n):
        words = [rng.choice(calm) for _ in range(60)]
        toxic = rng.random() < 0.25
        if toxic:
            for _ in range(4):
                words.insert(rng.randrange(60), rng.choice(bad) + rng.choice(["", "en", "os"]))
        docs.append((k, " ".join(words)))
        labels.append((k, int(toxic)))
    return docs, labels


def test_held_out_accuracy_and_whole_rows(spark, tmp_path):
    docs, labels = planted()
    odd = [(9001, None), (9002, ""), (9003, "zorkel " * 30000), (0, docs[0][1])]
    d = spark.createDataFrame(docs + odd, "doc_id long, text string").selectExpr("*", "1 as score", "2 as k")
    d.write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(labels, "doc_id long, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    rows = X.op10_toxicity(spark, str(tmp_path)).collect()
    assert len(rows) == len(docs) + len(odd)
    truth = dict(labels)
    held = [r for r in rows if r.doc_id in truth and zlib.crc32(str(r.doc_id).encode()) % 3 == 1]
    assert held and all(r.held_out for r in held) and sum(r.held_out for r in rows if r.doc_id in truth) == len(held)
    assert np.mean([r.predicted == truth[r.doc_id] for r in held]) > 0.97
    assert all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in rows)
    by = {r.doc_id: r for r in rows}
    assert by[9001].score == by[9002].score < 0.3 and by[9003].predicted == 1
    kept = X.reject(d, spark.createDataFrame(labels, "doc_id long, toxic int"))
    assert kept.columns == d.columns and {r.doc_id for r in kept.collect()} == {r.doc_id for r in rows if not r.predicted}


def test_without_labels_and_empty(spark):
    none = spark.createDataFrame([], "doc_id long, toxic int")
    d = spark.createDataFrame([(1, "you stupid idiot"), (2, "a calm text"), (None, None)], "doc_id long, text string")
    got = {r.doc_id: r.score for r in X.score(d, none).collect()}
    assert got[1] > 0.7 > 0.3 > got[2] == got[None]
    assert X.score(d.limit(0), none).count() == 0


def test_real_rows(spark, sf):
    sf = sf.replace("sf0.001", "sf0.01")
    truth = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = [r for r in X.op10_toxicity(spark, sf).collect() if r.held_out and r.doc_id in truth]
    assert np.mean([r.predicted == truth[r.doc_id] for r in rows]) > 0.93


def test_voters_overrule_wrong_labels_and_rows_without_a_label_teach():
    rng = np.random.default_rng(3)
    y = rng.random(6000) < 0.2
    hit, false = [0.8, 0.7, 0.75, 0.6, 0.7], [0.01, 0.02, 0.01, 0.03, 0.02]
    votes = np.column_stack([np.where(y, rng.random(6000) < h, rng.random(6000) < f) for h, f in zip(hit, false)]).astype(float)
    labels = np.where(rng.random(6000) < 0.04, ~y, y).astype(float)
    labels[rng.random(6000) < 0.6] = np.nan
    post, rate, _, prior = X.label_model(votes, None, labels)
    wrong = ~np.isnan(labels) & (labels != y)
    assert wrong.sum() > 50 and ((post[wrong] > 0.5) == y[wrong]).mean() > 0.7
    assert ((post > 0.5) == y).mean() > 0.97 and abs(prior[1] - 0.2) < 0.04
    # patterns with counts are the same as rows
    rows, times = np.unique(np.column_stack([votes, np.where(np.isnan(labels), 2, labels)]), axis=0, return_counts=True)
    given = np.where(rows[:, -1] == 2, np.nan, rows[:, -1])
    by_pattern = X.label_model(rows[:, :-1], times, given)
    assert np.allclose(by_pattern[1], rate, atol=1e-6)
    # accuracies of voters move with rows that have no label
    alone = X.label_model(votes[~np.isnan(labels)], None, labels[~np.isnan(labels)])
    assert not np.allclose(alone[1], rate, atol=1e-4)


def test_wrong_labels_do_not_spoil_the_scores(spark, tmp_path):
    docs, labels = planted(1500, 9)
    rng = random.Random(1)
    noisy = [(k, 1 - y if rng.random() < 0.05 else y) for k, y in labels if rng.random() < 0.7]
    spark.createDataFrame(docs, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame(noisy + [(0, 0), (0, 1)], "doc_id long, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    truth = dict(labels)
    rows = X.op10_toxicity(spark, str(tmp_path)).collect()
    assert np.mean([r.predicted == truth[r.doc_id] for r in rows]) > 0.98
