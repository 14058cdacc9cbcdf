import random
import zlib
from collections import defaultdict

import numpy as np
from cubemix import _tokenizer_assets
from cubemix.llm import packing as P
from cubemix.llm import tokens
from tokenizers import Tokenizer

REFERENCE = Tokenizer.from_file(_tokenizer_assets.path("byte_bpe_50k.json"))


def check(rows, docs, spare=0.01):
    want = defaultdict(list)
    for k, t in docs:
        want[k].append(np.array(REFERENCE.encode(t or "", add_special_tokens=False).ids + [0], dtype="<u4"))
    seqs, per_doc = defaultdict(list), defaultdict(list)
    for r in rows:
        seqs[r.sequence_id].append((r.offset, r.length))
        per_doc[r.doc_id].append(r)
    assert set(per_doc) == set(want)
    for k, pieces in per_doc.items():
        assert sum(p.length for p in pieces) == sum(map(len, want[k]))
        if len(want[k]) == 1:
            at = 0
            for p in sorted(pieces, key=lambda p: p.start):
                assert p.start == at and p.length > 0 and p.doc_tokens == len(want[k][0])
                assert zlib.crc32(want[k][0][at : at + p.length].tobytes()) == p.ids_crc32
                at += p.length
            assert at == len(want[k][0])
    for parts in seqs.values():
        at = 0
        for offset, length in sorted(parts):
            assert offset == at
            at += length
        assert at <= P.CAPACITY
    total = sum(sum(map(len, w)) for w in want.values())
    assert len(seqs) * P.CAPACITY <= total * (1 + spare) + 2 * P.CAPACITY


def test_differencing_balances():
    rng = random.Random(3)
    sizes = [rng.randint(1, 256) for _ in range(700)]
    window, sums = P.differencing(sizes, 40)
    assert sums.sum() == sum(sizes) and sums.max() - sums.min() <= 3
    back = np.bincount(window, weights=sizes, minlength=40)
    assert sorted(back) == sorted(sums)
    # the window count rises when capacity is exceeded
    assert len(set(P.windows([600, 600, 600]))) == 3


def test_whole_table(spark, sf):
    docs = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()]
    check(P.op2_packing(spark, sf).collect(), docs)


def test_edge_cases(spark):
    docs = [(1, None), (2, ""), (3, "a <|endoftext|> b"), (4, "lang " * 9000), (5, "é😀 \t\n  x"), (6, "dup"), (6, "dup"), (None, "n")]
    frame = spark.createDataFrame(docs, "doc_id long, text string").withColumnRenamed("text", "body")
    rows = P.pack(frame.coalesce(1), text="body").collect()
    check(rows, docs)
    assert P.pack(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def test_ids_equal_the_reference_on_odd_text():
    rng = random.Random(5)
    pools = [range(32, 127), range(0x80, 0x2FF), range(0x300, 0x1200), range(0x2000, 0x2100), range(0x3000, 0x3100), range(0x1F300, 0x1F700), [9, 10, 13, 11, 12, 0x85, 0xA0, 0x2028, 0x3000, 32, 32, 39]]
    for _ in range(3000):
        text = "".join(chr(rng.choice(rng.choice(pools))) for _ in range(rng.randint(1, 60)))
        assert tokens.ids(text).tolist() == REFERENCE.encode(text, add_special_tokens=False).ids, repr(text)
