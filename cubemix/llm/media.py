"""Media columns stored as content-defined chunks.

A payload is cut where a rolling gear hash of its last 32 bytes matches a mask, so equal stretches give
equal chunks wherever they stand.  A chunk's SHA-256 is its name.  Digests alone are grouped by Spark to
find, for each chunk that several payloads hold, its owner (the least payload digest, then place).

The stored form of a payload is its container: magic, payload length, chunk count, per chunk its digest, length and
block length, then the blocks, each the deflated samples of one chunk.  It depends on the payload alone, so
equal texts have equal containers.  The store has one row per distinct payload, its container with
every block that it owns; blocks that another payload owns are left out, and stand there.  Every block is
written once, and nothing is known of a payload but through the store: reading back takes the rows of the store,
fetches what is owned elsewhere by a join on the digest, puts the blocks in order, inflates and verifies each chunk
against its digest in the container, and the payload against the digest that the manifest of the documents holds.  A
damaged, swapped or missing chunk is an error.

Defined cases: null text is the empty text; an empty text is one block of 192 spaces; repeated rows and
rows with null or repeated doc_id each get their own result (payloads are known by their digests, not by
doc_id); other columns do not take part.
"""

from __future__ import annotations

import hashlib
import struct
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.llm.common import discard, settle
from cubemix.llm.shingles import stream

BLOCK = 192
LEAST, MOST = 512, 16384
MASK = np.uint32(((1 << 11) - 1) << 21)  # a cut about every 2 KB beyond the least size
WINDOW = 32
MAGIC = b"CDC1"
LEVEL = 6
ROUNDS = 2  # in which containers are written, so that their shuffle files are never all on disk
_GEAR = (stream(256, 131) >> np.uint64(32)).astype(np.uint32)


def payload(text: str | None) -> tuple[bytes, int]:
    """UTF-8 bytes padded with spaces to a positive multiple of BLOCK, and the unpadded size."""
    raw = (text or "").encode("utf-8", "surrogatepass")
    size = max(BLOCK, -(-len(raw) // BLOCK) * BLOCK)
    return raw.ljust(size, b"\x20"), len(raw)


def gear(data: np.ndarray) -> np.ndarray:
    """The rolling hash at every byte: sum of gear values shifted by age; ages of 32 and more fall out."""
    h = _GEAR[data]
    width = 1
    while width < WINDOW:
        older = np.zeros_like(h)
        older[width:] = h[:-width] << np.uint32(width)
        h = h + older
        width *= 2
    return h


def cuts(data: bytes) -> list[int]:
    """Ends of the chunks: the first match of the mask at least LEAST bytes on, MOST at the latest."""
    n = len(data)
    if n <= LEAST:
        return [n]
    marks = np.flatnonzero((gear(np.frombuffer(data, dtype=np.uint8)) & MASK) == 0) + 1
    ends, at = [], 0
    while n - at > LEAST:
        i = np.searchsorted(marks, at + LEAST)
        end = int(marks[i]) if i < len(marks) else n
        end = min(end, at + MOST, n)
        ends.append(end)
        at = end
    if at < n:
        ends.append(n)
    return ends


def chunks(data: bytes) -> list[bytes]:
    at, out = 0, []
    for end in cuts(data):
        out.append(data[at:end])
        at = end
    return out


_HEAD, _ENTRY = struct.Struct("<4sQI"), struct.Struct("<32sII")


def encode(parts: list[bytes]) -> bytes:
    """The container of a payload given as its chunks."""
    blocks = [zlib.compress(p, LEVEL) for p in parts]
    head = [_HEAD.pack(MAGIC, sum(map(len, parts)), len(parts))]
    head += [_ENTRY.pack(hashlib.sha256(p).digest(), len(p), len(b)) for p, b in zip(parts, blocks)]
    return b"".join(head + blocks)


def entries(stored: bytes) -> list[tuple[bytes, int, int]]:
    """Digest, length and block length of the chunks of a container."""
    if stored[:4] != MAGIC:
        raise ValueError("not a chunk container")
    count = _HEAD.unpack_from(stored)[2]
    return [_ENTRY.unpack_from(stored, _HEAD.size + _ENTRY.size * i) for i in range(count)]


def _blocks(stored: bytes, known: list[tuple[bytes, int, int]]) -> list[bytes]:
    at, out = _HEAD.size + _ENTRY.size * len(known), []
    for _, _, size in known:
        out.append(stored[at : at + size])
        at += size
    return out


def lighten(stored: bytes, away: set[int]) -> bytes:
    """A container without the blocks of the given places."""
    known = entries(stored)
    kept = [b for i, b in enumerate(_blocks(stored, known)) if i not in away]
    return stored[: _HEAD.size + _ENTRY.size * len(known)] + b"".join(kept)


def complete(light: bytes, lent: dict[int, bytes]) -> bytes:
    """The container, with the blocks that were left out put in again."""
    known = entries(light)
    at = _HEAD.size + _ENTRY.size * len(known)
    out = [light[:at]]
    for i, (_, _, size) in enumerate(known):
        if i in lent:
            out.append(lent[i])
        else:
            out.append(light[at : at + size])
            at += size
    return b"".join(out)


def decode(stored: bytes, name: bytes | None = None) -> bytes:
    """The payload of a container, every chunk verified, and its digest held to ``name``."""
    size, known = _HEAD.unpack_from(stored)[1], entries(stored)
    parts = []
    for (digest, length, _), block in zip(known, _blocks(stored, known)):
        try:
            part = zlib.decompress(block)
        except zlib.error as e:
            raise ValueError("a chunk is damaged or missing") from e
        if len(part) != length or hashlib.sha256(part).digest() != digest:
            raise ValueError("a chunk is damaged")
        parts.append(part)
    data = b"".join(parts)
    if len(data) != size:
        raise ValueError("the payload is incomplete")
    if name is not None and hashlib.sha256(data).digest() != name:
        raise ValueError("the payload is not the manifest's")
    return data


def features(data: bytes, count: int) -> str:
    """Length, mean, deviation and entropy (thousandths) of the samples, and the number of chunks."""
    hist = np.bincount(np.frombuffer(data, dtype=np.uint8), minlength=256)
    n = len(data)
    level = np.arange(256)
    mean = int((hist * level).sum()) / n
    spread = np.sqrt((hist * (level - mean) ** 2).sum() / n)
    p = hist[hist > 0] / n
    entropy = -(p * np.log2(p)).sum()
    return f"len={n};mean={round(1000 * mean)};sd={round(1000 * float(spread))};entropy={round(1000 * float(entropy))};chunks={count}"


def _batch(rows: list[tuple], schema: pa.Schema) -> pa.RecordBatch:
    columns = list(zip(*rows)) if rows else [()] * len(schema)
    return pa.RecordBatch.from_arrays([pa.array(c, f.type) for c, f in zip(columns, schema)], schema=schema)


_MANIFEST = "doc_id long, n_bytes long, media binary, chunks array<binary>"
_MANIFEST_ARROW = pa.schema([("doc_id", pa.int64()), ("n_bytes", pa.int64()), ("media", pa.binary()), ("chunks", pa.list_(pa.binary()))])
_BLOB = "media binary, stored binary"
_BLOB_ARROW = pa.schema([("media", pa.binary()), ("stored", pa.binary())])
_STORE = "media binary, digest binary, stored binary, part boolean"
_STORE_ARROW = pa.schema([("media", pa.binary()), ("digest", pa.binary()), ("stored", pa.binary()), ("part", pa.bool_())])
_RESULT = "media binary, payload_bytes long, payload_sha256 string, tail_crc32 long, media_bytes long, media_sha256 string, feature string"
_RESULT_ARROW = pa.schema(
    [("media", pa.binary()), ("payload_bytes", pa.int64()), ("payload_sha256", pa.string()), ("tail_crc32", pa.int64()), ("media_bytes", pa.int64()), ("media_sha256", pa.string()), ("feature", pa.string())]
)
_STEP = 500  # rows that are worked on at once


def _sha(data: bytes) -> bytes:
    return hashlib.sha256(data).digest()


def _manifest(batches):
    """The chunk list of every row, without bytes."""
    for batch in batches:
        for at in range(0, batch.num_rows, _STEP):
            rows = []
            for doc_id, text in zip(batch.column(0).slice(at, _STEP).to_pylist(), batch.column(1).slice(at, _STEP).to_pylist()):
                data, n = payload(text)
                rows.append((doc_id, n, _sha(data), [_sha(p) for p in chunks(data)]))
            yield _batch(rows, _MANIFEST_ARROW)


def _containers(turn: int):
    """The container of each payload of a round, once per task."""

    def run(batches):
        seen: set[bytes] = set()
        for batch in batches:
            for at in range(0, batch.num_rows, _STEP):
                rows = []
                for text in batch.column(0).slice(at, _STEP).to_pylist():
                    data, _ = payload(text)
                    name = _sha(data)
                    if name[0] % ROUNDS == turn and name not in seen:
                        if len(seen) > 500_000:
                            seen.clear()
                        seen.add(name)
                        rows.append((name, encode(chunks(data))))
                if rows:
                    yield _batch(rows, _BLOB_ARROW)

    return run


def _stored(batches):
    """media, stored, lent (places of chunks owned here and used elsewhere), borrowed (places of chunks owned
    elsewhere) -> the store's rows: containers, and the blocks that others need, under their digests."""
    for batch in batches:
        for at in range(0, batch.num_rows, _STEP):
            rows = []
            for media, stored, lent, borrowed in zip(*[c.slice(at, _STEP).to_pylist() for c in batch.columns]):
                if lent:
                    known = entries(stored)
                    blocks = _blocks(stored, known)
                    rows += [(None, known[i][0], blocks[i], False) for i in lent]
                rows.append((media, None, lighten(stored, {*borrowed, *(lent or ())}) if borrowed or lent else stored, bool(borrowed or lent)))
            yield _batch(rows, _STORE_ARROW)


def result_of(name: bytes, stored: bytes) -> tuple:
    """What is known of a medium once its container is read."""
    data = decode(stored, name)
    return (
        name,
        len(data),
        hashlib.sha256(data).hexdigest(),
        zlib.crc32(data[-16:]),
        len(stored),
        hashlib.sha256(stored).hexdigest(),
        features(data, len(entries(stored))),
    )


def _read(batches):
    """media, stored (without the blocks that stand under their digests), blocks array<struct<seq, stored>>."""
    for batch in batches:
        for at in range(0, batch.num_rows, _STEP):
            rows = []
            for media, stored, blocks in zip(*[c.slice(at, _STEP).to_pylist() for c in batch.columns]):
                rows.append(result_of(media, complete(stored, {b["seq"]: b["stored"] for b in blocks or ()})))
            yield _batch(rows, _RESULT_ARROW)


class Store:
    """Chunked payloads on disk: ``manifest`` (a row per document), ``rows`` (containers and lent blocks) and
    ``uses`` (digest, media, seq: where the blocks that stand under their digests belong)."""

    def __init__(self, manifest: DataFrame, rows: DataFrame, uses: DataFrame):
        self.manifest, self.rows, self.uses = manifest, rows, uses

    @staticmethod
    def write(docs: DataFrame, *, key: str = "doc_id", text: str = "text") -> Store:
        plain = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
        manifest = settle(plain.mapInArrow(_manifest, _MANIFEST), name="manifest")
        media = manifest.groupBy("media").agg(F.first("chunks").alias("chunks"))
        places = settle(media.select("media", F.posexplode("chunks").alias("seq", "digest")), name="places")
        shared = settle(  # written, so that both sides of the join are shuffled and a hot chunk can be split
            places.groupBy("digest")
            .agg(F.min(F.struct("media", "seq")).alias("owner"), F.count(F.lit(1)).alias("n"))
            .where("n > 1")
            .select("digest", "owner"),
            name="shared",
        )
        uses = settle(
            places.join(shared.hint("merge"), "digest").select("digest", "media", "seq", (F.struct("media", "seq") == F.col("owner")).alias("own")),
            name="uses",
        )
        discard(places, shared)
        flags = uses.groupBy("media").agg(
            F.collect_list(F.when(F.col("own"), F.col("seq"))).alias("lent"),
            F.collect_list(F.when(~F.col("own"), F.col("seq"))).alias("borrowed"),
        )
        flags = settle(flags, name="flags")
        rows = None
        for turn in range(ROUNDS):
            blobs = plain.select("text").mapInArrow(_containers(turn), _BLOB).dropDuplicates(["media"])
            part = blobs.join(flags, "media", "left").select("media", "stored", "lent", "borrowed").mapInArrow(_stored, _STORE)
            part = settle(part, name="store")
            rows = part if rows is None else rows.unionByName(part)
        discard(flags)
        return Store(manifest, rows, uses)

    def read(self) -> DataFrame:
        """doc_id, n_bytes and what the stored bytes say, one row per document; an error if bytes are missing
        or are not the manifest's."""
        lent = self.rows.where("digest IS NOT NULL").select("digest", "stored")
        blocks = (
            self.uses.join(lent.hint("merge"), "digest").select("media", F.struct("seq", "stored").alias("block"))
            .groupBy("media").agg(F.collect_list("block").alias("blocks"))
        )
        whole = self.rows.where("media IS NOT NULL AND NOT part").select("media", "stored", F.expr("cast(null AS array<struct<seq:int,stored:binary>>)").alias("blocks"))
        part = self.rows.where("media IS NOT NULL AND part").select("media", "stored").join(blocks, "media", "left")
        results = settle(whole.unionByName(part).mapInArrow(_read, _RESULT), name="media")
        found = self.manifest.select("doc_id", "n_bytes", "media").join(results, "media", "left")
        lost = F.raise_error(F.lit("a payload of the manifest is not in the store"))
        return found.select(
            "doc_id", "n_bytes",
            F.when(F.col("payload_bytes").isNull(), lost.cast("long")).otherwise(F.col("payload_bytes")).alias("payload_bytes"),
            *results.columns[2:],
        )


def round_trip(docs: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Store every payload in chunks, read it back, and return what was read, one row per row of ``docs``."""
    return Store.write(docs, key=key, text=text).read()


def op5_media(spark, sf_dir):
    return round_trip(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))


