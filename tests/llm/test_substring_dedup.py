import re

from cubemix.llm import substring_dedup as D

CUT = re.compile(r"(?<=\n)(?!\s)|(?<=[.!?,]\s)(?!\s)|(?<=[ \t])(?=[A-ZÀ-Þ])")


def brute(rows, min_words):
    cut = {}
    for k, t in rows:
        at, parts = 0, []
        for m in CUT.finditer(t or ""):
            if m.start() not in (0, len(t)) :
                parts.append(t[at : m.start()])
                at = m.start()
        parts.append((t or "")[at:])
        cut[k] = parts
    norm = lambda u: re.sub(r"\s+", " ", u.lower()).strip()
    seen, gone = set(), {}
    for k in sorted(cut):
        for i, u in enumerate(cut[k]):
            if not (n := norm(u)):
                continue
            if n in seen:
                w = n.count(" ") + 1
                gone.setdefault(k, []).append((i, w if w >= D.UNIT_WORDS else 0))
            seen.add(n)
    out = {}
    for k, parts in cut.items():
        drop, run = set(), []
        for i, w in gone.get(k, []) + [(10**9, 0)]:
            if run and i != run[-1][0] + 1:
                if sum(x[1] for x in run) >= min_words:
                    drop |= {x[0] for x in run}
                run = []
            run.append((i, w))
        out[k] = "".join(u for i, u in enumerate(parts) if i not in drop)
    return out


PASSAGE = " ".join(f"Alpha{i} beta gamma delta{i} epsilon." for i in range(12))
ROWS = [
    (1, "Start of one here. " + PASSAGE + " and the rest of it."),
    (2, "other words before " + PASSAGE + " after that."),
    (3, "License line.\n" + "Unique sentence number three stays."),
    (4, "License line.\n" + "Unique sentence number four stays."),
    (5, None),
    (6, ""),
    (7, PASSAGE + "\n" + PASSAGE),
    (8, "x " * 3000),
]


def test_single_words_are_no_passage(spark):
    rows = [(1, "OF!! FOR!! WAS!! THE!! " * 20), (2, "THE!! WAS!! FOR!! OF!! " * 20), (3, "Que " * 200)]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    assert {r.doc_id: r.text for r in D.dedup(frame).collect()} == dict(rows)


def test_equals_brute_force(spark):
    frame = spark.createDataFrame(ROWS, "doc_id long, text string")
    got = {r.doc_id: r for r in D.dedup(frame).collect()}
    want = brute(ROWS, D.MIN_WORDS)
    for k, t in ROWS:
        assert (got[k].text or "") == want[k]
    assert got[5].text is None and got[2].text == "other words before  after that.".replace("  ", " ")
    s = got[2].removed[0]
    assert ROWS[1][1][s.start : s.end].strip() == PASSAGE
    assert got[3].text == ROWS[2][1] and got[4].text == ROWS[3][1]
    assert not PASSAGE[:20] in got[7].text


def test_lines_and_paragraphs(spark):
    line = "one two three four five six"
    rows = [(1, f"{line}\nkeep a"), (2, f"keep b\n{line}\nkeep c"), (2, f"keep b\n{line}\nkeep c")]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    got = [r.text for r in D.dedup(frame, pattern=D.LINE, min_words=5).orderBy("doc_id").collect()]
    assert got == [f"{line}\nkeep a", "keep b\nkeep c", "keep b\nkeep c"]
    rows = [(1, "p one two three\n\nq"), (2, "r\n\np one two three\n\ns")]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    got = [r.text for r in D.dedup(frame, pattern=D.PARAGRAPH, min_words=4).orderBy("doc_id").collect()]
    assert got == ["p one two three\n\nq", "r\n\ns"]


def test_empty_table_and_extra_columns(spark):
    assert D.dedup(spark.createDataFrame([], "doc_id long, text string")).count() == 0
    frame = spark.createDataFrame([(None, "a b", 1, 2, 3)], "doc_id long, text string, k int, at int, h int")
    assert D.dedup(frame).collect()[0].h == 3


def test_long_passages_go_whatever_their_form(spark):
    prose = " ".join(f"word{i} of" for i in range(30))
    shout = " ".join(f"SHOUT{i}" for i in range(60))
    title = " ".join(f"Title{i}" for i in range(60))
    rows = [
        (1, f"begin {prose} one {shout} two {title} end"),
        (2, f"else {prose} three"),
        (3, f"Quite {shout} four"),
        (4, f"{PASSAGE} é {title} five"),
        (5, f"{PASSAGE} six {prose}"),
        (5, f"{PASSAGE} six {prose}"),
        (None, prose),
    ]
    frame = spark.createDataFrame(rows, "doc_id long, text string")
    got = D.dedup(frame).collect()
    kept = sorted(((r.doc_id, r.text) for r in got), key=str)
    want = [(1, rows[0][1]), (2, "else three"), (3, "Quite four"), (4, f"{PASSAGE} é five"), (5, "six "), (5, "six "), (None, "")]
    assert kept == sorted(want, key=str)
    whole = dict(rows)
    for r in got:
        left, at = "", 0
        for s in r.removed:
            left += whole[r.doc_id][at : s.start]
            at = s.end
        assert left + whole[r.doc_id][at:] == r.text


def replay(rows):
    """Units, then windows of words, by brute force."""
    rough = brute(rows, D.MIN_WORDS)
    seen, want = set(), {}
    for k in sorted(rough):
        text, gone = rough[k], set()
        starts = [m.start() for m in re.finditer(r"\S+", text)] + [len(text)]
        words = text.lower().split()
        for i in range(len(words) - D.SPAN + 1):
            window = tuple(words[i : i + D.SPAN])
            if len(set(window)) < D.VARIETY:
                continue
            if window in seen:
                gone |= set(range(starts[i], starts[i + D.SPAN]))
            seen.add(window)
        want[k] = "".join(c for i, c in enumerate(text) if i not in gone)
    return rough, want


def test_whole_table_equals_units_then_windows(spark, sf):
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    rough, want = replay(rows)
    got = {r.doc_id: r.text or "" for r in D.op7_substring_dedup(spark, sf).collect()}
    assert got == want != rough


def test_rows_that_share_an_id_keep_their_own_text(spark):
    rows = [(1, "one " + PASSAGE), (2, "two words of its own"), (2, "three " + PASSAGE), (None, "four is unique"), (None, "five " + PASSAGE), (None, "five " + PASSAGE)]
    got = D.dedup(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    want = [(1, rows[0][1]), (2, rows[1][1]), (2, "three "), (None, rows[3][1]), (None, "five "), (None, "five ")]
    assert sorted(((r.doc_id, r.text) for r in got), key=str) == sorted(want, key=str)
    other = D.dedup(spark.createDataFrame([("b", "one " + PASSAGE), ("a", "two " + PASSAGE)], "doc_id string, text string")).collect()
    assert sorted(len(r.text) for r in other) == [4, 4 + len(PASSAGE)]


def test_names_like_the_operators_own_pass_through(spark):
    frame = spark.createDataFrame([(1, PASSAGE, 7, 8, 9, 10), (2, PASSAGE, 7, 8, 9, 10)], "doc_id long, text string, _rank int, _lost int, _places int, r int")
    got = D.dedup(frame).orderBy("doc_id").collect()
    assert [(r.text, r._rank, r._lost, r._places, r.r) for r in got] == [(PASSAGE, 7, 8, 9, 10), ("", 7, 8, 9, 10)]
