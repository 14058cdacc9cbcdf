from test_near_dup import brute as near_brute
from test_packing import check as check_packed
from test_secrets import brute_entropy
from test_substring_dedup import replay

import corpus_pipeline
from cubemix.llm import toxicity


def masked(text):
    at, out = 0, ""
    for start, _, end in brute_entropy(text):
        if start >= at:
            out += text[at:start] + "[SECRET]"
        at = max(at, end)
    return out + text[at:]


def test_stages_against_brute_force(spark, sf):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    model = toxicity.train(docs, spark.read.parquet(f"{sf}/labels.parquet"))
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    rows = [r for r, s in zip(rows, model.scores([t for _, t in rows])) if s < toxicity.THRESHOLD]
    groups = near_brute(rows)
    rows = [(k, t) for k, t in rows if groups[k][1] == k]
    _, cleaned = replay(rows)
    want = [(k, masked(cleaned[k])) for k, _ in rows]
    frame = docs
    for _, stage in corpus_pipeline.STAGES[:-1]:
        before = frame.count()
        frame = stage(spark, frame, sf)
        assert frame.columns == docs.columns and frame.schema.simpleString() == docs.schema.simpleString()
        assert frame.count() <= before
    assert sorted((r.doc_id, r.text) for r in frame.collect()) == sorted(want)
    assert all(r.n_chars == len(r.text) for r in frame.collect())
    check_packed(corpus_pipeline.run(spark, sf).collect(), want)


def odd_documents(spark):
    passage = " ".join(f"Alpha{i} beta gamma delta{i} epsilon." for i in range(12))
    rows = [
        (1, "one " + passage, "en", "s", 1), (2, "two " + " ".join(f"own{i}" for i in range(70)) + " " + passage, None, None, None), (3, None, "en", "s", None),
        (4, "", "en", "s", 0), (5, "token=abcdef123 x " + "w " * 40000, "en", "s", 5), (6, "same text here", "en", "s", 6),
        (6, "same text here", "en", "s", 6), (7, "same text here", "en", "s", 7), (None, "no id", "en", "s", 8),
        (8, "\n" * 50, "en", "s", 9), (9, "x" * 300_000, "en", "s", 9),
    ]
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long")
    return frame.selectExpr("*", "11 as removed", "'b' as base", "12 as found", "0.5 as score", "13 as node", "14 as k", "15 as h", "16 as at", "17 as root")


def test_stages_take_odd_rows_and_clashing_names(spark, sf):
    frame = odd_documents(spark)
    counts = []
    for _, stage in corpus_pipeline.STAGES[:-1]:
        frame = stage(spark, frame, sf)
        rows = frame.collect()
        assert frame.columns == odd_documents(spark).columns
        assert all((r.removed, r.base, r.found, r.node, r.root) == (11, "b", 12, 13, 17) for r in rows)
        counts.append(len(rows))
    texts = {r.doc_id: r.text for r in rows}
    assert counts == [11, 10, 10, 10] and texts[3] is None and "[SECRET]" in texts[5] and texts[1].startswith("one Alpha0")
    assert texts[2].startswith("two own0") and texts[2].endswith("own69 ") and 7 not in texts and texts[None] == "no id"
    assert corpus_pipeline.STAGES[-1][1](spark, frame, sf).count() > 0


def test_stages_take_empty_tables(spark, sf):
    frame = odd_documents(spark).limit(0)
    for _, stage in corpus_pipeline.STAGES:
        assert stage(spark, frame, sf).count() == 0
