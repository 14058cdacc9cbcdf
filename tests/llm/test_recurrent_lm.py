import math
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from cubemix.llm import recurrent_lm as R


def small(seed=1, n=9):
    masses = np.array([5.0, 40, 30, 20, 10, 6, 4, 3, 2])[:n]
    return R.Network.fresh(masses, classes=3, hidden=5, seed=seed)


def test_words_of_many_texts():
    texts = ["a B  a", None, "", " \t\x0b\x0c\r\n ", " Ä\u00a0ä É\x1cx\u2003y ", "x" * 9000 + " B", "\x85 \x1f a\n\nb\x00c", "a B  a"]
    for some in (texts, [], [None], ["  "], ["one"]):
        found, sizes = R.cut(pa.array(some, pa.string()))
        assert found.to_pylist() == [w for t in some for w in R.words(t)]
        assert sizes.tolist() == [len(R.words(t)) for t in some]


def test_chances_sum_to_one_and_start_as_unigram():
    net = small()
    states = np.random.default_rng(0).standard_normal((4, 5)).astype(np.float32)
    total = sum(np.exp(net.log_chances(states, np.full(4, t))) for t in range(9))
    assert np.allclose(total, 1, atol=1e-5)
    zero = net.log_chances(np.zeros((9, 5), dtype=np.float32), np.arange(9))
    masses = np.array([5.0, 40, 30, 20, 10, 6, 4, 3, 2])
    assert np.allclose(np.exp(zero), masses / masses.sum(), atol=1e-5)


def test_score_carries_the_state_over_windows():
    net = small()
    rng = np.random.default_rng(3)
    docs = [np.append(rng.integers(1, 9, n), 0) for n in (0, 1, 23, 24, 25, 100, 7)]
    got = net.score(docs)
    for doc, value in zip(docs, got):
        h, last, total = np.zeros((1, 5), dtype=np.float32), np.array([0]), 0.0
        for token in doc:
            h = net.step(last, h)
            last = np.array([token])
            total += net.log_chances(h, last)[0]
        assert abs(total - value) < 1e-3


def test_lanes_of_documents_are_full(monkeypatch):
    net, turns, turn = small(), [], R._turn
    rng = np.random.default_rng(9)
    docs = [np.append(rng.integers(1, 9, n), 0) for n in rng.integers(0, 150, 1000)]
    monkeypatch.setattr(R, "_turn", lambda x, u, h: turns.append(len(h)) or turn(x, u, h))
    got = net.score(docs)
    # as many steps as the longest document needs, or all lanes together
    assert len(turns) <= 1.1 * max(max(map(len, docs)), sum(map(len, docs)) / R.GROUP)
    assert np.allclose(got, [net.score([doc])[0] for doc in docs], atol=1e-3)
    assert net.score([]).shape == (0,)


def test_lanes_hold_every_document_once():
    sizes = [5, 1, 9, 1, 1, 3, 2]
    lanes = R._lanes(sizes, 3)
    assert sorted(i for lane in lanes for i in lane) == list(range(7))
    loads = [sum(sizes[i] for i in lane) for lane in lanes]
    assert loads == sorted(loads, reverse=True) and loads[0] == 9


def test_counts_in_bounded_parts(monkeypatch):
    texts = ["a b a", None, "", "B c", "a " * 2000, "c"]
    want = Counter(w for t in texts for w in R.words(t))
    batches = [pa.RecordBatch.from_arrays([pa.array(part, pa.string())], names=["text"]) for part in (texts[:3], [], texts[3:])]
    for held in (1, 10, 10**9):
        monkeypatch.setattr(R, "HELD", held)
        got = Counter()
        for batch in R._count(batches):
            assert batch.schema.types == [pa.binary(), pa.int64()]
            got.update(dict(zip(*(c.to_pylist() for c in batch.columns))))
        assert got == want
    assert list(R._count([])) == []


def test_sums_of_stretches():
    sizes = np.array([1, 2, 40, 1, R.SHORT, R.SHORT + 1, 3])
    rows = np.random.default_rng(2).standard_normal((sizes.sum(), 4))
    starts = np.cumsum(sizes) - sizes
    assert np.allclose(R._stretch_sums(rows, starts), np.add.reduceat(rows, starts, axis=0))
    keys = np.array([3, 0, 3, 70_000, 1, 0])
    assert R._order(keys, 70_001).tolist() == np.argsort(keys, kind="stable").tolist()


def test_gradient_against_differences():
    net = small()
    for name in ("enter", "back", "to_class", "class_bias", "to_word", "word_bias"):
        setattr(net, name, getattr(net, name).astype(np.float64))
    states = np.random.default_rng(0).standard_normal((6, 5))
    targets = np.array([0, 1, 3, 5, 8, 8])
    grads = [np.zeros_like(p) for p in net.params()]
    d = net._output_gradient(states, targets, grads)
    loss = lambda: -net.log_chances(states, targets).sum()
    for p, g in zip(net.params()[2:], grads[2:]):
        at = tuple(s // 2 for s in p.shape)
        keep = p[at]
        p[at] = keep + 1e-5
        up = loss()
        p[at] = keep - 1e-5
        assert abs((up - loss()) / 2e-5 - g[at]) < 1e-4
        p[at] = keep
    keep = states[2, 3]
    states[2, 3] = keep + 1e-5
    up = loss()
    states[2, 3] = keep - 1e-5
    assert abs((up - loss()) / 2e-5 - d[2, 3]) < 1e-4


def test_gradient_through_time_against_differences():
    rng = np.random.default_rng(6)
    block, h, last = rng.integers(0, 9, (3, 7)), rng.standard_normal((3, 5)) / 4, np.array([0, 4, 4])
    seen = []

    class Watched:
        def move(self, params, grads, read, m, rate):
            seen.append((read, [g.copy() for g in grads]))

    net = small()
    for name in ("enter", "back", "to_class", "class_bias", "to_word", "word_bias"):
        setattr(net, name, getattr(net, name).astype(np.float64))
    loss = lambda: -net._window(block, h, last, 0.0, Watched(), True)[2]
    loss()
    read, (entered, turned, *_) = seen[0]
    for p, g, rows in ((net.enter, entered, read), (net.back, turned, range(5))):
        for i, row in enumerate(rows):
            for column in (0, 4, 7, 11, 14):
                keep = p[row, column]
                p[row, column] = keep + 1e-5
                up = loss()
                p[row, column] = keep - 1e-5
                assert abs((up - loss()) / 2e-5 - g[i, column]) < 1e-4
                p[row, column] = keep


def test_scores_beyond_an_exponential_stay_finite():
    net = small()
    net.to_class *= 4000
    net.to_word *= 4000
    states = np.random.default_rng(0).uniform(-1, 1, (20, 5)).astype(np.float32)
    got = net.log_chances(states, np.arange(20) % 9)
    assert np.isfinite(got).all() and (got <= 1e-3).all() and got.min() < -100


def test_learning_finds_order():
    net = small()
    losses = net.learn(np.tile(np.array([2, 5, 7, 3, 0]), 3000), epochs=3, streams=8)
    assert losses[-1] < 0.3 < losses[0]


def base(rows):
    held = {k: zlib.crc32(str(k).encode()) % 5 == 1 for k, _ in rows}
    counts, ends = Counter(), 0
    for k, t in rows:
        if not held[k]:
            counts.update(R.words(t))
            ends += 1
    n, v = sum(counts.values()) + ends, len(counts) + 1
    z = math.log10(n + 0.5 * (v + 1))
    out = {}
    for k, t in rows:
        ws = R.words(t)
        value = sum(math.log10(counts[w] + 0.5) for w in ws) + math.log10(ends + 0.5) - (len(ws) + 1) * z
        out[k] = (held[k], len(ws) + 1, sum(counts[w] > 0 for w in ws) + 1, n, value)
    return out


def test_base_equals_brute_force_and_model_beats_it(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    want = base(rows)
    got = R.op8_recurrent_lm(spark, sf).collect()
    assert len(got) == len(rows)
    for r in got:
        w = want[r.doc_id]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == w[:4]
        assert abs(r.base_score - w[4]) < 1e-6 * max(1, abs(w[4]))
    held = [r for r in got if r.held_out]
    assert sum(r.score for r in held) > sum(r.base_score for r in held)


def test_small_head_repeats_and_odd_rows(spark):
    rng = random.Random(4)
    rows = [(i, " ".join(f"w{int(rng.paretovariate(0.7))}" for _ in range(rng.randint(1, 60)))) for i in range(60)]
    rows += [(100, None), (101, ""), (102, "once " * 5000), (103, "É é A a")]
    want = base(rows + [rows[3]])
    frame = spark.createDataFrame(rows + [rows[3]], "doc_id long, text string").selectExpr("*", "1 as n", "2 as h")
    got = R.score(frame, head=10, vocabulary=5, teach=20).collect()
    assert len(got) == len(rows) + 1
    for r in got:
        w = want[r.doc_id]
        assert (r.n_tokens, r.n_known, r.train_tokens) == w[1:4]
        assert abs(r.base_score - w[4]) < 1e-6 * max(1, abs(w[4])) and np.isfinite(r.score)
    assert R.score(frame.limit(0)).count() == 0


def test_every_training_row_teaches(spark):
    rng = random.Random(8)
    rows = []
    for i in range(600):
        at = rng.randrange(20)
        rows.append((i, " ".join(f"w{(at + j) % 20}" for j in range(60))))
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    got = [r for r in R.score(frame, teach=1).collect() if zlib.crc32(str(r.doc_id).encode()) % 5 == 1]
    tokens = sum(r.n_tokens for r in got)
    assert sum(r.score - r.base_score for r in got) / tokens > 0.4  # without the other rows it stays at the base
    kept = [t for i, t in rows if zlib.crc32(str(i).encode()) % 5 != 1]
    plain = frame.where(R.fold("doc_id") != R.HELD_OUT)
    trained, _ = R.train(frame, teach=1)
    assert sum(R.learn_round(plain, trained, k) for k in range(R.ROUNDS)) == sum(len(t.split()) + 1 for t in kept)


def test_vocabulary_grows_with_the_rows(spark):
    frame = spark.range(100_000).selectExpr("id as doc_id", "concat('w', id % 3000) as text")
    trained, _ = R.train(frame, teach=1)
    assert len(trained.tokens) == int(R.GROWTH * np.sqrt(trained.ends)) > R.VOCABULARY
