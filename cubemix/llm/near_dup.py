"""Near-duplicate groups: SuperMinHash signatures, banding, verification on full shingle sets, components.

Signature.  Each shingle draws a pseudo-random permutation of the registers, step by step; at step j it
offers ``j + uniform`` to the register that its permutation names.  A register keeps the least offer.
Ranks of one shingle differ over all registers (they are a permutation), which is what lowers the
variance against independent hashes.  Once every register of a document holds an offer of step j or
less, later steps cannot change it and the document stops: long documents need one or two steps.

Banding.  ``BANDS`` bands of ``ROWS`` registers.  A pair at the threshold 0.85 shares no band with
probability (1 - 0.85**5)**20 < 1e-5.

Groups.  Documents with equal shingle sets are one node (its least doc_id), found by a partial
aggregation on the set's digest, so copies never meet in one task.  Of each bucket every member is
verified against the bucket's least member only; components follow.  The documents of buckets that then
still hold more than one component are compared across components behind an exact prefix and position
filter (``_across``), so no link that could join two components is missed, pairs inside a component, which
cannot change it, are never made, and a large group costs what it links, not its square.  Verification
computes both full sets from the texts.

Defined cases: null and empty texts and texts without words have an empty set, link with nothing and are
kept; rows with null doc_id take no part (component_id null, kept); repeated rows are copies of one
another; rows that share an id but not the text are compared by one of their texts (the least as packed), and all
stay if one does; other columns of the input pass through ``keep_one``.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.llm.common import discard, settle, spare, tidied
from cubemix.llm.components import connected
from cubemix.llm.shingles import mix, set_digest, shingle_sets, stream

BANDS, ROWS = 20, 5
REGISTERS = BANDS * ROWS
PERCENT = 85

_U = np.uint64
_GOLDEN = 0x9E3779B97F4A7C15
_LOW = _U((1 << 56) - 1)
_BAND = stream(ROWS, 71) | _U(1)
SLOT_BITS = 20  # of the table of shingle counts that orders the prefixes
SLOT_CHUNK = 1 << 14
CHUNK = 150_000  # shingles whose permutations are held at once


def signatures(sets: list[np.ndarray], registers: int = REGISTERS) -> np.ndarray:
    """uint64[len(sets), registers]; the offer's step is in the top byte.  Empty sets get all ones."""
    out = np.full((len(sets), registers), np.iinfo(np.uint64).max, dtype=_U)
    at, group, size = 0, [], 0
    for i, s in enumerate(sets):
        group.append(s)
        size += len(s)
        if size >= CHUNK or i == len(sets) - 1:
            _fill(group, out[at : i + 1], registers)
            at, group, size = i + 1, [], 0
    return out


def _fill(sets: list[np.ndarray], out: np.ndarray, registers: int) -> None:
    elements = np.concatenate(sets)
    owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    flat = out.reshape(-1)
    order = None
    for j in range(registers):
        if not len(elements):
            return
        h = mix(elements + _U(_GOLDEN * (j + 1) % (1 << 64)))
        k = j + (((h >> _U(32)) * _U(registers - j)) >> _U(32)).astype(np.int64)
        if order is None:  # step 0: the permutation is still the identity
            place = k
        else:
            rows = np.arange(len(elements))
            place = order[rows, k].astype(np.int64)
            order[rows, k] = order[:, j]
            order[:, j] = place
        np.minimum.at(flat, owner * registers + place, (_U(j) << _U(56)) | (h & _LOW))
        open_ = (out >> _U(56)).max(axis=1) > _U(j)
        stay = open_[owner]
        if order is None:
            elements, owner, k = elements[stay], owner[stay], k[stay]
            order = np.empty((len(elements), registers), dtype=np.uint8)
            order[:] = np.arange(registers, dtype=np.uint8)
            rows = np.arange(len(elements))
            order[rows, k] = 0
            order[:, 0] = k
        elif not stay.all():
            elements, owner, order = elements[stay], owner[stay], order[stay]


def band_keys(sig: np.ndarray) -> np.ndarray:
    """int64[n, BANDS]"""
    parts = sig.reshape(len(sig), -1, ROWS)
    return mix((parts * _BAND).sum(axis=2, dtype=_U) + np.arange(parts.shape[1], dtype=_U)).astype(np.int64)


def _sign(batches):
    for batch in batches:
        ids, texts = batch.column(0), batch.column(1)
        for at in range(0, batch.num_rows, 512):
            sets = shingle_sets(texts.slice(at, 512).to_pylist())
            keys = band_keys(signatures(sets))
            yield pa.RecordBatch.from_arrays(
                [
                    ids.slice(at, 512),
                    pa.array([len(s) for s in sets], pa.int64()),
                    pa.array([set_digest(s) for s in sets], pa.binary()),
                    pa.array(list(keys), pa.list_(pa.int64())),
                ],
                names=["doc_id", "n_shingles", "digest", "keys"],
            )


def _pack(batches):
    squeeze = zstandard.ZstdCompressor(level=3)
    for batch in batches:
        packed = [squeeze.compress((t or "").encode("utf-8", "surrogatepass")) for t in batch.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(packed, pa.binary())], names=["doc_id", "packed"])


def _verify(batches):
    """a, b, linked: by the full sets of both texts; the set of the last b is kept, as rows come by b."""
    unpack = zstandard.ZstdDecompressor()
    last: tuple = (None, None)
    for batch in batches:
        a, b = batch.column(0).to_pylist(), batch.column(1).to_pylist()
        pa_, pb = batch.column(2), batch.column(3)
        keep: list[bool] = []
        for at in range(0, len(a), 256):
            left = shingle_sets(
                [unpack.decompress(x.as_py()).decode("utf-8", "surrogatepass") for x in pa_.slice(at, 256)]
            )
            for i, mine in enumerate(left, start=at):
                raw = pb[i].as_py()
                if last[0] != raw:
                    last = (raw, shingle_sets([unpack.decompress(raw).decode("utf-8", "surrogatepass")])[0])
                both = np.intersect1d(mine, last[1], assume_unique=True).size
                union = len(mine) + len(last[1]) - both
                keep.append(union > 0 and 100 * both >= PERCENT * union)
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), batch.column(1), pa.array(keep, pa.bool_())], names=["a", "b", "linked"]
        )


def _verified(pairs: DataFrame, texts: DataFrame) -> DataFrame:
    mine = texts.select(F.col("doc_id").alias("a"), F.col("packed").alias("pa"))
    other = texts.select(F.col("doc_id").alias("b"), F.col("packed").alias("pb"))
    joined = pairs.select("a", "b").join(mine.hint("merge"), "a").join(other.hint("merge"), "b").select("a", "b", "pa", "pb")
    return joined.mapInArrow(tidied(_verify), "a long, b long, linked boolean").where("linked").select("a", "b")


def _close_in_size(x: str, y: str):
    """Necessary for a link: the smaller set has at least PERCENT of the larger one's size."""
    return F.least(x, y) * 100 >= F.greatest(x, y) * PERCENT


def _ordered(shingles: np.ndarray, counts: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The shingles, rarest slot first, and their slots' counts: one order for all documents."""
    seen = counts[(shingles >> _U(64 - SLOT_BITS)).astype(np.int64)]
    order = np.lexsort((shingles, seen))
    return shingles[order], seen[order]


def _slot_counts(batches):
    unpack = zstandard.ZstdDecompressor()
    counts = np.zeros(1 << SLOT_BITS, dtype=np.int64)
    for batch in batches:
        for at in range(0, batch.num_rows, 256):
            for s in shingle_sets([unpack.decompress(x.as_py()).decode("utf-8", "surrogatepass") for x in batch.column(0).slice(at, 256)]):
                np.add.at(counts, (s >> _U(64 - SLOT_BITS)).astype(np.int64), 1)
    yield _chunked({i: c for i, c in enumerate(np.minimum(counts, 0xFFFF).astype(np.uint16).reshape(-1, SLOT_CHUNK))})


def _chunked(parts: dict[int, np.ndarray]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays(
        [pa.array(list(parts), pa.int32()), pa.array([c.tobytes() for c in parts.values()], pa.binary())],
        names=["chunk", "counts"],
    )


def _slot_sums(batches):
    """One row per chunk of slots: the sums over the tasks, held one array per chunk."""
    sums: dict[int, np.ndarray] = {}
    for batch in batches:
        for chunk, raw in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            add = np.frombuffer(raw, dtype=np.uint16).astype(np.int64)
            sums[chunk] = sums[chunk] + add if chunk in sums else add
    yield _chunked({k: np.minimum(v, 0xFFFF).astype(np.uint16) for k, v in sums.items()})


def _across(rest: DataFrame) -> DataFrame:
    """a > b: the pairs of ``rest`` (node, n, root, packed) of different roots that may be linked.

    Exact prefix filter: with all sets in one order, rare shingles first, linked sets share one of the first
    ``n - 0.85 n + 1`` shingles; where their first common shingle stands bounds what they can share at all.
    The order comes from the counts of ``2**SLOT_BITS`` slots, an array of fixed size.  Documents that differ
    from a large group in rare shingles of their own meet nobody here.  On each shingle only the rows
    outside its most frequent root are joined with the others."""
    spark = rest.sparkSession
    tally = (
        rest.select("packed").mapInArrow(tidied(_slot_counts), "chunk int, counts binary")
        .repartition("chunk").mapInArrow(tidied(_slot_sums), "chunk int, counts binary")
    )
    counts = np.zeros((1 << SLOT_BITS) // SLOT_CHUNK * SLOT_CHUNK, dtype=np.uint16).reshape(-1, SLOT_CHUNK)
    for r in tally.collect():  # 2**SLOT_BITS counts of two bytes
        counts[r.chunk] = np.frombuffer(r.counts, dtype=np.uint16)
    counts = counts.reshape(-1)
    shared = spark.sparkContext.broadcast(counts)

    def prefixes(batches):
        unpack, counts = zstandard.ZstdDecompressor(), shared.value
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part = batch.slice(at, 256)
                sets = shingle_sets([unpack.decompress(x.as_py()).decode("utf-8", "surrogatepass") for x in part.column(2)])
                out: list[list] = [[], [], [], [], []]
                for node, root, s in zip(part.column(0).to_pylist(), part.column(1).to_pylist(), sets):
                    n = len(s)
                    first, seen = _ordered(s, counts)
                    last = n - -(-PERCENT * n // 100) + 1
                    at_ = np.flatnonzero(seen[:last] > 1)
                    for column, values in zip(out, (first[at_].astype(np.int64), at_, np.full(len(at_), node), np.full(len(at_), n), np.full(len(at_), root))):
                        column.append(values)
                if any(map(len, out[0])):
                    yield pa.RecordBatch.from_arrays(
                        [pa.array(np.concatenate(c), pa.int64()) for c in out], names=["h", "at", "node", "n", "root"]
                    )

    rows = settle(
        rest.select("node", "root", "packed").mapInArrow(tidied(prefixes), "h long, at long, node long, n long, root long"),
        name="prefixes",
    )
    per_root = rows.groupBy("h", "root").agg(F.count(F.lit(1)).alias("n"))
    mixed = settle(
        per_root.groupBy("h")
        .agg(F.max(F.struct("n", "root")).alias("top"), F.count(F.lit(1)).alias("roots"))
        .where("roots > 1")
        .select("h", F.col("top.root").alias("top")),
        name="mixed",
    )
    held = settle(rows.join(mixed, "h"), name="held")
    minor = held.where("root != top").select("h", F.col("at").alias("i"), F.col("node").alias("x"), F.col("n").alias("nx"), F.col("root").alias("rx"))
    room = F.least(F.col("nx") - F.col("i"), F.col("n") - F.col("at"))
    return (
        held.join(minor, "h")
        .where((F.col("root") != F.col("rx")) & (room * (100 + PERCENT) >= (F.col("nx") + F.col("n")) * PERCENT))
        .select(F.greatest("x", "node").alias("a"), F.least("x", "node").alias("b"))
        .distinct()
    )


def groups(docs: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id, kept: one row per row of ``docs``."""
    plain = docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text"))
    sets = settle(
        plain.mapInArrow(tidied(_sign), "doc_id long, n_shingles long, digest binary, keys array<long>"), name="sets"
    )
    nodes = settle(
        sets.where("n_shingles > 0 AND doc_id IS NOT NULL")
        .groupBy("digest")
        .agg(F.min("doc_id").alias("node"), F.first("n_shingles").alias("n"), F.first("keys").alias("keys")),
        name="nodes",
    )
    spread = nodes.select("node", "n", F.posexplode("keys").alias("band", "h"))
    shared = settle(  # written, so that both sides of the join are shuffled and a hot bucket can be split
        spread.groupBy("band", "h")
        .agg(F.min("node").alias("least"), F.max("node").alias("most"))
        .where("least != most")
        .select("band", "h", "least"),
        name="shared",
    )
    members = settle(spread.join(shared.hint("merge"), ["band", "h"]), name="members")
    sized = nodes.groupBy("node").agg(F.max("n").alias("least_n"))
    stars = settle(
        members.where("node != least")
        .select(F.col("node").alias("a"), F.col("least").alias("b"), "n")
        .distinct()
        .join(sized.withColumnRenamed("node", "b"), "b")
        .where(_close_in_size("n", "least_n"))
        .select("a", "b"),
        name="stars",
    )
    involved = members.select(F.col("node").alias("doc_id")).distinct()
    texts = settle(
        plain.where("doc_id IS NOT NULL").mapInArrow(tidied(_pack), "doc_id long, packed binary")
        .join(involved.hint("merge"), "doc_id", "left_semi")
        .groupBy("doc_id").agg(F.min("packed").alias("packed")),
        name="texts",
    )
    links = settle(_verified(stars, texts), name="links")
    labels = connected(links)
    labelled = (
        members.join(labels.withColumnRenamed("id", "node"), "node", "left")
        .select("band", "h", "node", "n", F.coalesce("root", "node").alias("root"))
    )
    open_ = settle(
        labelled.groupBy("band", "h")
        .agg(F.min("root").alias("r0"), F.max("root").alias("r1"))
        .where("r0 != r1")
        .select("band", "h"),
        name="open",
    )
    rest = labelled.join(open_, ["band", "h"]).groupBy("node").agg(F.max("n").alias("n"), F.first("root").alias("root"))
    across = _across(settle(texts.withColumnRenamed("doc_id", "node").join(rest, "node"), name="rest"))
    more = settle(_verified(across.join(stars, ["a", "b"], "left_anti"), texts), name="links")
    final = connected(links.unionByName(more)) if more.limit(1).count() else labels
    named = settle(
        nodes.join(final.withColumnRenamed("id", "node"), "node", "left").select(
            "digest", F.coalesce("root", "node").alias("component")
        ),
        name="named",
    )
    discard(nodes, shared, members, stars, texts, links, open_, more)
    none = F.col("n_shingles") == 0
    return (
        sets.select("doc_id", "n_shingles", "digest")
        .join(named, "digest", "left")
        .select(
            "doc_id",
            "n_shingles",
            F.when(none | F.col("doc_id").isNull(), F.col("doc_id")).otherwise(F.col("component")).alias("component_id"),
        )
        .withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))
    )


def keep_one(docs: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The rows of ``docs`` whose document stands for its group, all columns unchanged; of rows that share an id all
    stay if one does."""
    gone = spare(docs, "lost")
    lost = groups(docs, key=key, text=text).groupBy(F.col("doc_id").alias(gone)).agg(F.max("kept").alias("kept")).where("NOT kept").select(gone)
    return docs.join(lost, F.col(key) == F.col(gone), "left_anti")


def op3_near_dup(spark, sf_dir):
    return groups(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
