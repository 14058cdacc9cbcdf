import hashlib
import random
import zlib

import numpy as np
import pytest
from cubemix.llm import media as M


def slow_gear(data):
    h, out = 0, []
    for b in data:
        h = ((h << 1) + int(M._GEAR[b])) & 0xFFFFFFFF
        out.append(h)
    return out


def test_gear_equals_the_rolling_form():
    data = random.Random(1).randbytes(3000)
    assert M.gear(np.frombuffer(data, dtype=np.uint8)).tolist() == slow_gear(data)


def test_cuts_survive_an_insertion_and_container_verifies():
    rng = random.Random(2)
    data = rng.randbytes(200_000)
    moved = data[:1000] + b"inserted" + data[1000:]
    a, b = M.chunks(data), M.chunks(moved)
    assert b"".join(a) == data and all(M.LEAST <= len(p) <= M.MOST for p in a[:-1])
    assert len(set(a) & set(b)) >= len(a) - 4
    stored = M.encode(a)
    assert M.decode(stored) == data
    broken = bytearray(M.encode([b"x" * 600, b"y" * 600]))
    broken[20] ^= 1
    with pytest.raises(ValueError):
        M.decode(bytes(broken))


def slow_container(data):
    """The stored form, from its description alone."""
    marks = [i + 1 for i, h in enumerate(slow_gear(data)) if h & int(M.MASK) == 0]
    parts, at = [], 0
    while len(data) - at > M.LEAST:
        end = min([*[m for m in marks if m >= at + M.LEAST][:1], len(data)])
        end = min(end, at + M.MOST)
        parts.append(data[at:end])
        at = end
    parts += [data[at:]] if at < len(data) else []
    blocks = [zlib.compress(p, M.LEVEL) for p in parts]
    head = b"CDC1" + len(data).to_bytes(8, "little") + len(parts).to_bytes(4, "little")
    for p, b in zip(parts, blocks):
        head += hashlib.sha256(p).digest() + len(p).to_bytes(4, "little") + len(b).to_bytes(4, "little")
    return head + b"".join(blocks)


def expected(text):
    data, n = M.payload(text)
    return n, len(data), hashlib.sha256(data).hexdigest(), zlib.crc32(data[-16:])


def test_round_trip(spark, tmp_path):
    rng = random.Random(3)
    words = [f"wörd{i}" for i in range(500)]
    long = " ".join(rng.choice(words) for _ in range(9000))
    rows = [(1, None), (2, ""), (3, "a"), (4, "é" * 96), (5, long), (6, long + " tail"), (7, "head " + long), (8, long), (8, long), (None, long), (9, "x" * 192), (10, "z" * 100_000)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    got = M.op5_media(spark, str(tmp_path)).collect()
    assert len(got) == len(rows)
    for doc_id, text in rows:
        for r in [r for r in got if r.doc_id == doc_id]:
            assert (r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == expected(text)
            stored = slow_container(M.payload(text)[0])
            assert (r.media_bytes, r.media_sha256) == (len(stored), hashlib.sha256(stored).hexdigest())
            assert r.feature == M.features(M.payload(text)[0], len(M.chunks(M.payload(text)[0])))


def test_whole_table_and_empty(spark, sf):
    texts = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    got = M.op5_media(spark, sf).collect()
    assert len(got) == len(texts)
    assert all((r.n_bytes, r.payload_bytes, r.payload_sha256, r.tail_crc32) == expected(texts[r.doc_id]) for r in got)
    assert M.round_trip(spark.createDataFrame([], "doc_id long, text string")).count() == 0


def stored_texts(spark):
    rng = random.Random(5)
    words = [f"w{i}" for i in range(800)]
    shared = " ".join(rng.choice(words) for _ in range(6000))
    rows = [(1, "one " + shared), (2, "two " + shared), (3, " ".join(rng.choice(words) for _ in range(3000))), (4, "short")]
    return M.Store.write(spark.createDataFrame(rows, "doc_id long, text string"))


def test_every_block_is_stored_once_and_only_once(spark):
    store = stored_texts(spark)
    rows = store.rows.collect()
    assert all(r.stored for r in rows)
    lent = {bytes(r.digest) for r in rows if r.digest is not None}
    assert len(lent) == sum(r.digest is not None for r in rows) > 5
    blocks = [d for r in rows if r.media is not None for d, b in held(r.stored)]
    assert not lent & set(blocks) and len(set(blocks)) == len(blocks)
    assert lent | set(blocks) == {bytes(c) for r in store.manifest.collect() for c in r.chunks}


def held(stored):
    """Digests of the blocks that a row of the store holds: those whose bytes are there."""
    known = M.entries(bytes(stored))
    at, out = 16 + 40 * len(known), []
    for digest, length, size in known:
        block = bytes(stored)[at : at + size]
        try:
            same = hashlib.sha256(zlib.decompress(block)).digest() == digest
        except zlib.error:
            same = False
        if same:
            out.append((digest, block))
            at += size
    return out


@pytest.mark.parametrize("harm", ["damage", "drop", "swap", "lose"])
def test_a_harmed_store_is_an_error(spark, harm):
    store = stored_texts(spark)
    assert store.read().count() == 4
    rows = [tuple(r) for r in store.rows.collect()]
    at = [i for i, r in enumerate(rows) if r[1] is not None]
    if harm == "damage":
        raw = bytearray(rows[at[0]][2])
        raw[len(raw) // 2] ^= 1
        rows[at[0]] = (*rows[at[0]][:2], bytes(raw), rows[at[0]][3])
    elif harm == "drop":
        del rows[at[0]]
    elif harm == "swap":
        a, b = at[:2]
        rows[a], rows[b] = (*rows[a][:2], rows[b][2], rows[a][3]), (*rows[b][:2], rows[a][2], rows[b][3])
    else:
        del rows[next(i for i, r in enumerate(rows) if r[0] is not None and not r[3])]
    broken = M.Store(store.manifest, spark.createDataFrame(rows, store.rows.schema), store.uses)
    with pytest.raises(Exception, match="damaged|missing|incomplete|manifest"):
        broken.read().collect()


def test_a_container_under_another_name_is_an_error():
    with pytest.raises(ValueError):
        M.decode(M.encode([b"x" * 600]), hashlib.sha256(b"y" * 600).digest())
