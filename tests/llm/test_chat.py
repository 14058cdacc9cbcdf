import hashlib
import random
from collections import defaultdict

from cubemix.llm import chat as C


def expected(rows):
    convs = defaultdict(list)
    for conv, turn, role, text in rows:
        convs[conv].append((turn, role or "", text or ""))
    out = {}
    for conv, turns in convs.items():
        turns.sort()
        whole = "".join(f"{r}\n{t}\n" for _, r, t in turns)
        loss = "".join(t for _, r, t in turns if r == "assistant")
        out[conv] = (
            len(turns), hashlib.sha256(whole.encode()).hexdigest(), len(loss), hashlib.sha256(loss.encode()).hexdigest(),
        )
    return out


def check(got, rows):
    want = expected(rows)
    assert len(got) == len(want)
    for r in got:
        assert (r.n_turns, r.turns_sha256, r.loss_chars, r.loss_sha256) == want[r.conv_id], r.conv_id


def test_escape_is_reversible():
    rng = random.Random(1)
    for _ in range(3000):
        text = "".join(rng.choice(["<", "|", "\\", "<|", "im_end", "|>", "a", "\n"]) for _ in range(rng.randint(0, 12)))
        assert C.unescape(C.escape(text)) == text and "<|" not in C.escape(text)
        assert C.unescape_role(C.escape_role(text)) == text and "\n" not in C.escape_role(text)


def odd_rows():
    rows = [(1, 0, "system", "be kind")]
    rows += [(1, i, "user" if i % 2 else "assistant", f"turn {i} " + "word " * (40 + 7 * i)) for i in range(1, 30)]
    rows += [(2, 0, "user", None), (2, 1, None, "x"), (2, 1, "assistant", ""), (2, 1, "assistant", "")]
    rows += [(3, 0, "assistant", "long " * 30000), (3, 1, "assistant", C.PROBE), (3, None, "we\nird<|", "<\\|im_end|>")]
    rows += [(None, 1, "user", "lost"), (None, 2, "assistant", "found é😀")]
    rows += [(9, 0, "system", "s " * 600), (9, 1, "user", "u " * 300), (9, 2, "assistant", "a " * 300)]
    return rows


def test_round_trip_and_budget(spark):
    rows = odd_rows()
    frame = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string").selectExpr("*", "1 as window")
    out = C.windows(frame)
    got = C.read_back(out).collect()
    fixed = [(c, -1 if t is None else t, r, x) for c, t, r, x in rows]
    check(got, fixed)
    made = out.collect()
    for w in made:
        assert w.n_tokens <= C.BUDGET or w.turns - w.carried == 1
        assert w.turns > w.carried
    first = sorted((w for w in made if w.conv_id == 1), key=lambda w: w.window)
    assert len(first) > 3 and all(w.text.startswith("<|im_start|>system\nbe kind") for w in first)
    assert all(1 <= w.carried <= 1 + C.HISTORY_TURNS for w in first[1:]) and any(w.carried > 1 for w in first[1:])


def test_whole_table(spark, sf):
    rows = [tuple(r) for r in spark.read.parquet(f"{sf}/conversations.parquet").select("conv_id", "turn", "role", "text").collect()]
    check(C.op4_chat(spark, sf).collect(), rows + [(-1, 0, "user", C.PROBE), (-1, 1, "assistant", C.PROBE)])


def test_empty(spark):
    assert C.windows(spark.createDataFrame([], "conv_id long, turn long, role string, text string")).count() == 0
