import math
from collections import Counter

import numpy as np
from cubemix import _tokenizer_assets
import sentencepiece
from cubemix.llm import piece_sampling as P

MODEL = sentencepiece.SentencePieceProcessor(model_file=_tokenizer_assets.path("piece_bpe_32k.model"))


def every(text):
    """All segmentations of a short text with their chances, by recursion."""
    v = P.vocabulary()
    known = {p: i for i, p in enumerate(v.pieces) if np.isfinite(v.logs[i]) and not MODEL.is_byte(i)}
    norm = P.MARK + text.replace(" ", P.MARK)

    def go(at):
        if at == len(norm):
            return [((), 0.0)]
        found = []
        for n in range(1, v.depth + 1):
            i = known.get(norm[at : at + n])
            if i is not None and at + n <= len(norm):
                found += [((i, *rest), v.logs[i] + s) for rest, s in go(at + n)]
        if norm[at] not in known:
            raw = tuple(b + v.bytes_at for b in norm[at].encode())
            found += [((*raw, *rest), len(raw) * v.logs[v.bytes_at] + s) for rest, s in go(at + 1)]
        return found

    units = go(0)
    total = np.logaddexp.reduce([s for _, s in units])
    return {ids: math.exp(s - total) for ids, s in units}


def test_first_sample_follows_the_chances():
    want = every("the cat")
    n = 6000
    seen = Counter(tuple(s[0][0].tolist()) for s in P.sample(["the cat"] * n, list(range(n)), 1))
    assert set(seen) <= set(want)
    for ids, p in want.items():
        assert abs(seen[ids] / n - p) < 4 * math.sqrt(p * (1 - p) / n) + 1e-3


def test_pairs_are_samples_without_replacement():
    want = every("abc")
    n = 8000
    seen = Counter()
    for got in P.sample(["abc"] * n, list(range(n)), 2):
        a, b = (tuple(g[0].tolist()) for g in got)
        assert a != b
        assert abs(math.exp(got[0][1]) - want[a]) < 1e-9 and abs(math.exp(got[1][1]) - want[b]) < 1e-9
        assert got[0][2] > got[1][2]
        seen[a, b] += 1
    for a in want:
        for b in want:
            if a != b:
                p = want[a] * want[b] / (1 - want[a])
                assert abs(seen[a, b] / n - p) < 4 * math.sqrt(p * (1 - p) / n) + 1.5e-3


def test_inclusion_scores_are_unbiased():
    want = every("ab")
    n, total = 4000, Counter()
    for got in P.sample(["ab"] * n, list(range(n)), 2):
        for ids, log, _, inclusion in got:
            total[tuple(ids.tolist())] += math.exp(log) / inclusion
    for ids, p in want.items():  # Horvitz-Thompson weights give each segmentation its chance
        assert abs(total[ids] / n - p) < 0.05


def test_all_segmentations_and_odd_texts():
    want = every("ab")
    got = P.sample(["ab"], [7], 50)[0]
    assert {tuple(g[0].tolist()) for g in got} == set(want) and all(g[3] == 1.0 for g in got)
    texts = ["a\tb\n c  d", "é😀ñ 　x", "  lead and trail  ", "x" * 3000, "\x00\x01", "日本語 text ①", None, ""]
    for text, found in zip(texts, P.sample(texts, range(len(texts)), 3)):
        assert len({tuple(g[0].tolist()) for g in found}) == len(found) >= 1
        for g in found:
            assert P.decode(g[0]) == (text or "") == MODEL.decode(g[0].tolist())


def test_query(spark, sf, tmp_path):
    rows = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    out = P.op9_piece_sampling(spark, sf).collect()
    assert len(out) == P.SAMPLES * rows.count() and all(r.decoded_ok and 0 < r.inclusion <= 1 for r in out)
    again = P.segmentations(rows.repartition(3), ids=True).collect()
    assert {(r.doc_id, r.rank, r.ids_crc32, r.n_pieces) for r in again} == {(r.doc_id, r.rank, r.ids_crc32, r.n_pieces) for r in out}
    odd = spark.createDataFrame([(1, "a b"), (1, "a b"), (None, "c"), (2, None)], "doc_id long, text string").selectExpr("*", "1 as rank")
    got = P.segmentations(odd).collect()
    assert len(got) == 7 and len({r.ids_crc32 for r in got if r.doc_id == 1}) == 2
    assert P.segmentations(odd.limit(0)).count() == 0
