"""Sampled SentencePiece segmentations without replacement, and decoding.

A normalised text (space as the mark, one mark in front) is cut into units that no piece crosses: marks
and what follows them, and, where no piece of the vocabulary joins the two, signs behind letters.  The
lattice of a unit has an edge for every piece of the vocabulary and, where a
character is no piece, one edge of its byte pieces.  Pieces get chances from the rank of their merge
(proportional to 1 / (rank + 2)); backward sums over the lattice turn them into the chance of each
edge given its place, so a whole text's segmentation is a product of such choices.

Sampling is a perturbed A* search.  The root draws a Gumbel value, the largest of all perturbed
segmentations.  Going down, the chosen edge keeps the value of its parent; all other edges of that place
form one node, whose largest perturbed value is a Gumbel variable of their joint mass, cut off at the
parent's value.  The best node of the queue is opened next, and so the segmentations come out in descending
order of perturbed log chance: a sample without replacement.  The value of the best node left in the queue
is the threshold; a segmentation's inclusion score is the chance that its own value exceeds it.

Each draw is a hash of the row's key, the sample's number and the place, so rows are reproducible wherever
they run.  Lattices are built for the distinct units of a group of documents, and choices are made for all
units of the group at once.

Defined cases: null and empty texts have the one empty segmentation with chance 1; a text with fewer
segmentations than asked for gives all of them; repeated rows give equal samples; a null key is its own
seed; other columns do not take part.  The mark itself in a text is read as a space, as the vocabulary does.
"""

from __future__ import annotations

import functools
import re
import zlib
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cubemix.llm.shingles import mix

MARK = "▁"
SAMPLES = 2
GROUP_CHARS = 6_000_000
BLOCK = 6_000  # units whose lattices are built at once: their arrays stay in the processor's cache
PART_UNITS = 60_000  # units of texts that are drawn at once
TABLE_BITS = 18
UNIT = f"{MARK}*[^{MARK}]+|{MARK}+"
LETTERS, SIGNS = "A-Za-zÀ-ÖØ-öø-ÿ", ".,!?;:\"%|()"
_U = np.uint64

OUT = (
    "doc_id long, rank int, n_pieces long, log_chance double, perturbed double, inclusion double, "
    "ids_crc32 long, decoded_ok boolean"
)


@dataclass
class Vocabulary:
    pieces: list[str]
    logs: np.ndarray  # log chance of each id
    chars: np.ndarray  # sorted code points of pieces
    keys: np.ndarray  # trie as an open hash table: node * (len(chars) + 1) + char, or -1
    nodes: np.ndarray  # the node each key leads to
    accept: np.ndarray  # node -> id or -1
    depth: int
    bytes_at: int  # id of the piece of byte 0
    flat: np.ndarray  # what all pieces decode to, as bytes
    begins: np.ndarray  # id -> its first byte there
    sizes: np.ndarray  # id -> number of its bytes
    unit: re.Pattern  # cuts a normalised text into units


def _slot(key: np.ndarray) -> np.ndarray:
    return ((key.astype(_U) * _U(0x9E3779B97F4A7C15)) >> _U(64 - TABLE_BITS)).astype(np.int64)


def _lookup(v: Vocabulary, key: np.ndarray) -> np.ndarray:
    """The node that each key leads to, or -1."""
    at = _slot(key)
    there = v.keys[at]
    open_ = np.flatnonzero((there != key) & (there >= 0))
    while len(open_):
        at[open_] = (at[open_] + 1) & (len(v.keys) - 1)
        there = v.keys[at[open_]]
        open_ = open_[(there != key[open_]) & (there >= 0)]
    return np.where(v.keys[at] == key, v.nodes[at], -1)


@functools.lru_cache(maxsize=2)
def vocabulary(path: str | None = None) -> Vocabulary:
    from cubemix import _tokenizer_assets
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=path or _tokenizer_assets.path("piece_bpe_32k.model"))
    pieces = [model.id_to_piece(i) for i in range(len(model))]
    byte_ids = [i for i in range(len(model)) if model.is_byte(i)]
    plain = [i for i in range(len(model)) if not (model.is_byte(i) or model.is_control(i) or model.is_unknown(i))]
    rank = np.full(len(pieces), 0.0)
    rank[plain] = np.arange(len(plain))
    rank[byte_ids] = len(plain)
    chance = 1 / (rank + 2)
    real = np.zeros(len(pieces), dtype=bool)
    real[plain + byte_ids] = True
    chance[~real] = 0
    with np.errstate(divide="ignore"):
        logs = np.log(chance / chance.sum())
    chars = np.array(sorted({ord(c) for i in plain for c in pieces[i]}), dtype=np.int64)
    place = {int(c): k for k, c in enumerate(chars)}
    wide = len(chars) + 1
    children: dict[int, int] = {}
    accept = [-1]
    for i in plain:
        node = 0
        for c in pieces[i]:
            key = node * wide + place[ord(c)]
            if key not in children:
                children[key] = len(accept)
                accept.append(-1)
            node = children[key]
        accept[node] = i
    keys = np.full(1 << TABLE_BITS, -1, dtype=np.int64)
    nodes = np.zeros(1 << TABLE_BITS, dtype=np.int32)
    for key, node in children.items():
        at = int(_slot(np.array([key]))[0])
        while keys[at] >= 0:
            at = (at + 1) & ((1 << TABLE_BITS) - 1)
        keys[at], nodes[at] = key, node
    raw = [p.replace(MARK, " ").encode() for p in pieces]
    for k, i in enumerate(byte_ids):
        raw[i] = bytes([k])
    across = re.compile(f"[{LETTERS}][{SIGNS}]")
    apart = not any(across.search(pieces[i]) for i in plain)  # then a sign behind a letter starts a unit
    sizes = np.array([len(r) for r in raw])
    return Vocabulary(
        pieces, logs, chars, keys, nodes, np.array(accept), max(len(pieces[i]) for i in plain), byte_ids[0],
        np.frombuffer(b"".join(raw), dtype=np.uint8), np.cumsum(sizes) - sizes, sizes,
        re.compile(f"{MARK}*[{LETTERS}]+(?=[{SIGNS}])|{UNIT}" if apart else UNIT),
    )


@dataclass
class Lattice:
    first: np.ndarray  # unit -> its first state; a state is a place in a unit
    start: np.ndarray  # state -> its first edge; one more entry at the end
    piece: np.ndarray  # edge -> id, or -1 - code point for byte pieces
    follow: np.ndarray  # edge -> next state, -1 at the unit's end
    log: np.ndarray  # edge -> log chance given the state
    reach: np.ndarray  # edge -> state number plus chance of this and earlier edges: ascending


def lattice(units: list[str], v: Vocabulary) -> Lattice:
    """Lattices of all units, block by block, as one."""
    parts = [_block(units[at : at + BLOCK], v) for at in range(0, len(units), BLOCK)]
    states = np.cumsum([0, *[len(p.start) - 1 for p in parts]])
    edges = np.cumsum([0, *[len(p.piece) for p in parts]])
    return Lattice(
        np.concatenate([p.first + n for p, n in zip(parts, states)]),
        np.concatenate([*[p.start[:-1] + n for p, n in zip(parts, edges)], edges[-1:]]),
        np.concatenate([p.piece for p in parts]),
        np.concatenate([np.where(p.follow >= 0, p.follow + n, -1) for p, n in zip(parts, states)]),
        np.concatenate([p.log for p in parts]),
        np.concatenate([p.reach + n for p, n in zip(parts, states)]),
    )


def _block(units: list[str], v: Vocabulary) -> Lattice:
    text = np.frombuffer("".join(units).encode("utf-32-le", "surrogatepass"), dtype=np.uint32).astype(np.int64)
    sizes = np.array([len(u) for u in units], dtype=np.int64)
    ends = np.cumsum(sizes)
    end_of = np.repeat(ends, sizes)
    n, wide = len(text), len(v.chars) + 1
    spot = np.minimum(np.searchsorted(v.chars, text), len(v.chars) - 1)
    code = np.where(v.chars[spot] == text, spot, len(v.chars))
    at, node = np.arange(n), np.zeros(n, dtype=np.int64)
    found_at, found_len, found_id = [], [], []
    alone = np.ones(n, dtype=bool)
    for length in range(1, v.depth + 1):
        inside = at + length <= end_of[at]
        at, node = at[inside], node[inside]
        key = node * wide + code[at + length - 1]
        node = _lookup(v, key)
        live = node >= 0
        at, node = at[live], node[live].astype(np.int64)
        ids = v.accept[node]
        hit = ids >= 0
        found_at.append(at[hit])
        found_len.append(np.full(int(hit.sum()), length))
        found_id.append(ids[hit])
        if length == 1:
            alone[at[hit]] = False
        if not len(at):
            break
    raw = np.flatnonzero(alone)
    found_at.append(raw)
    found_len.append(np.ones(len(raw), dtype=np.int64))
    found_id.append(-1 - text[raw])
    fans = np.zeros(n, dtype=np.int64)
    for at in found_at:
        fans[at] += 1
    start = np.concatenate([[0], np.cumsum(fans)])
    place = np.repeat(np.arange(n), fans)
    length, ids = np.empty(len(place), dtype=np.int64), np.empty(len(place), dtype=np.int64)
    free = start[:-1].copy()
    for at, sizes_, found in zip(found_at, found_len, found_id):  # shorter edges of a place come first
        length[free[at]], ids[free[at]] = sizes_, found
        free[at] += 1
    log = v.logs[np.maximum(ids, 0)]
    lone = np.flatnonzero(ids < 0)
    if len(lone):
        point = text[place[lone]]
        log[lone] = (1 + (point > 0x7F) + (point > 0x7FF) + (point > 0xFFFF)) * v.logs[v.bytes_at]
    back = np.zeros(n + 1)
    goal = place + length
    inner = goal < end_of[place]
    left = end_of - np.arange(n)  # characters to the unit's end
    by_left = np.argsort(left.astype(np.uint16) if len(left) and left.max() < 1 << 16 else left, kind="stable")
    bounds = np.searchsorted(left[by_left], np.arange(1, int(left.max(initial=0)) + 2))
    for a, b in zip(bounds[:-1], bounds[1:]):
        states = by_left[a:b]
        counts = start[states + 1] - start[states]
        heads = np.cumsum(counts) - counts
        edges = np.repeat(start[states] - heads, counts) + np.arange(int(counts.sum()))
        value = log[edges] + np.where(inner[edges], back[np.minimum(goal[edges], n)], 0.0)
        top = np.maximum.reduceat(value, heads)
        back[states] = top + np.log(np.add.reduceat(np.exp(value - np.repeat(top, counts)), heads))
    log = log + np.where(inner, back[goal], 0.0) - back[place]
    chance = np.exp(log)
    total = np.cumsum(chance)
    reach = place + np.minimum(1.0, total - (total[start[:-1]] - chance[start[:-1]])[place])
    return Lattice(ends - sizes, start, ids, np.where(inner, goal, -1), np.minimum(log, 0.0), reach)


def _uniform(key: np.ndarray, place: np.ndarray, salt: int) -> np.ndarray:
    """In (0, 1), from the row's key and a place."""
    h = mix(key + (place.astype(_U) * _U(4096) + _U(salt)) * _U(0x9E3779B97F4A7C15))
    return ((h >> _U(12)).astype(np.float64) + 0.5) / 2.0**52


def walk(net: Lattice, states: np.ndarray, key: np.ndarray, place: np.ndarray, salt: int) -> tuple[np.ndarray, np.ndarray]:
    """Edges of one sampled path from each state to its unit's end, path after path, and their bounds."""
    live, now = np.arange(len(states)), states
    taken: list[tuple[np.ndarray, np.ndarray]] = []
    steps = np.zeros(len(states) + 1, dtype=np.int64)
    turn = 0
    while len(live):
        u = _uniform(key[live], place[live] * _U(1 << 20) + _U(turn), salt)
        edge, goal, last = net.start[now], now + u, net.start[now + 1] - 1
        short = np.flatnonzero((net.reach[edge] < goal) & (edge < last))
        while len(short):  # on to the first edge that reaches the draw
            edge[short] += 1
            there = edge[short]
            short = short[(net.reach[there] < goal[short]) & (there < last[short])]
        taken.append((live, edge))
        steps[1:][live] += 1
        now = net.follow[edge]
        more = now >= 0
        live, now = live[more], now[more]
        turn += 1
    bounds = np.cumsum(steps)
    edges = np.empty(int(bounds[-1]), dtype=np.int64)
    for turn, (who, edge) in enumerate(taken):
        edges[bounds[who] + turn] = edge
    return edges, bounds


def below(log_mass: np.ndarray, top: np.ndarray, u: np.ndarray) -> np.ndarray:
    """A Gumbel variable of that log mass, given that it is below ``top``."""
    with np.errstate(divide="ignore", over="ignore"):
        return -np.logaddexp(-top, np.log(-np.log(u)) - log_mass)


def _rest(log: np.ndarray) -> np.ndarray:
    with np.errstate(divide="ignore"):
        return np.log(np.maximum(0.0, -np.expm1(log)))


class _Path:
    """One sampled segmentation and the nodes that it left in the queue.

    ``drawn`` holds, per decision from ``own`` on, the Gumbel draw of the edges not taken.  Cut off at the
    path's value, all of them keep their order, so only the best one's cut value is ever computed; a
    node that was opened keeps the value of what is still left of it in ``again``."""

    __slots__ = ("edges", "before", "drawn", "perturbed", "own", "again")

    def __init__(self, edges, before, drawn, perturbed, own):
        self.edges, self.before, self.drawn, self.perturbed, self.own = edges, before, drawn, perturbed, own
        self.again: dict[int, float] = {}

    def best(self) -> tuple[float, int]:
        """Value and decision of the best node left, or (-inf, -1)."""
        top, at = -np.inf, -1
        if len(self.drawn):
            k = int(self.drawn.argmax())
            if self.drawn[k] > -np.inf:
                top, at = -float(np.logaddexp(-self.perturbed, -self.drawn[k])), k
        for k, value in self.again.items():
            if value > top:
                top, at = value, k
        return top, at


class _Numbers(dict):
    """Numbers units in the order in which they are first met."""

    def __missing__(self, unit: str) -> int:
        self[unit] = n = len(self)
        return n


def sample(texts: list[str | None], keys: list, samples: int = SAMPLES, path: str | None = None) -> list[list[tuple]]:
    """Per text its samples in order: (ids, log chance, perturbed value, inclusion score)."""
    v = vocabulary(path)
    index = _Numbers()
    owner, which = [], []
    for i, text in enumerate(texts):
        if text:
            units = v.unit.findall(MARK + text.replace(" ", MARK))
            which.append(np.array(list(map(index.__getitem__, units)), dtype=np.int64))
            owner.append(i)
    out: list[list[tuple]] = [[(np.empty(0, dtype=np.uint32), 0.0, 0.0, 1.0)] for _ in texts]
    if not owner:
        return out
    net = lattice(list(index), v)
    begin = load = 0
    for d, units in enumerate(which):  # a part of the group at a time: its arrays stay in the cache
        load += len(units)
        if load >= PART_UNITS or d == len(which) - 1:
            _draw(net, v, owner[begin : d + 1], which[begin : d + 1], keys, samples, out)
            begin, load = d + 1, 0
    return out


def _draw(net: Lattice, v: Vocabulary, owner: list[int], which: list[np.ndarray], keys: list, samples: int, out: list) -> None:
    """The samples of some texts, given their units, into ``out``."""
    seeds = np.array([xxhash.xxh64_intdigest(f"{keys[i]}") for i in owner], dtype=_U)
    sizes = np.array([len(w) for w in which])
    unit_at = np.concatenate([[0], np.cumsum(sizes)])
    firsts = net.first[np.concatenate(which)]
    number = np.concatenate([np.arange(s) for s in sizes]).astype(_U)
    edges, bounds = walk(net, firsts, np.repeat(seeds, sizes), number, 1)
    doc_bounds = bounds[unit_at]
    counts = np.diff(doc_bounds)
    root = -np.log(-np.log(_uniform(seeds, np.zeros(len(seeds)), 2)))
    log = net.log[edges]
    total = np.concatenate([[0.0], np.cumsum(log)])
    before = total[:-1] - np.repeat(total[doc_bounds[:-1]], counts)
    seat = np.arange(len(edges)) - np.repeat(doc_bounds[:-1], counts)
    drawn = before + _rest(log) - np.log(-np.log(_uniform(np.repeat(seeds, counts), seat, 3)))
    paths: list[list[_Path]] = []
    for d in range(len(owner)):
        a, b = doc_bounds[d], doc_bounds[d + 1]
        paths.append([_Path(edges[a:b], before[a:b], drawn[a:b], float(root[d]), 0)])
    left_out: list[dict] = [{} for _ in owner]  # (path, decision) -> edges already opened there
    for turn in range(1, samples):
        starts, begins, opened = [], [], []
        for d, mine in enumerate(paths):
            if len(mine) < turn:
                continue
            tops = [p.best() for p in mine]
            best = max(range(len(mine)), key=lambda j: tops[j][0])
            p, (value, at) = mine[best], tops[best]
            if at < 0:
                continue
            edge = int(p.edges[p.own + at])
            state = int(np.searchsorted(net.start, edge, side="right") - 1)
            gone = left_out[d].setdefault((best, at), [edge])
            others = [e for e in range(net.start[state], net.start[state + 1]) if e not in gone]
            chance = np.exp(net.log[others])
            u = _uniform(seeds[d : d + 1], np.array([p.own + at]), 10 * turn + 4)[0]
            pick = others[min(int(np.searchsorted(np.cumsum(chance) / chance.sum(), u)), len(others) - 1)]
            gone.append(pick)
            rest = float(np.exp(net.log[[e for e in others if e != pick]]).sum())
            w = _uniform(seeds[d : d + 1], np.array([p.own + at]), 10 * turn + 5)
            if len(p.again) == 0:
                p.drawn = p.drawn.copy()
            p.drawn[at] = -np.inf
            p.again[at] = float(below(p.before[p.own + at] + np.log(np.array([rest])), np.array([value]), w)[0]) if len(others) > 1 else -np.inf
            # the unit of this decision goes on from the picked edge; later units are drawn anew
            done = int((net.follow[p.edges[: p.own + at]] < 0).sum())
            begin = [int(net.follow[pick])] if net.follow[pick] >= 0 else []
            later = firsts[unit_at[d] + done + 1 : unit_at[d + 1]]
            starts.append(np.concatenate([np.array(begin, dtype=np.int64), later]))
            opened.append((d, p, p.own + at, pick, value))
        if not opened:
            break
        lengths = np.array([len(s) for s in starts])
        seed = np.repeat(seeds[[o[0] for o in opened]], lengths)
        spot = np.concatenate([np.arange(n) for n in lengths]).astype(_U) if len(lengths) else np.empty(0, dtype=_U)
        new, bounds = walk(net, np.concatenate(starts), seed, spot, 10 * turn + 6)
        cut = bounds[np.concatenate([[0], np.cumsum(lengths)])]
        for (d, p, at, pick, value), a, b in zip(opened, cut[:-1], cut[1:]):
            tail = new[a:b]
            log = net.log[tail]
            head = p.before[at] + net.log[pick]
            before = head + np.concatenate([[0.0], np.cumsum(log)])[:-1] if len(tail) else np.empty(0)
            u = _uniform(np.full(len(tail), seeds[d]), np.arange(len(tail)), 10 * turn + 7)
            drawn = before + _rest(log) - np.log(-np.log(u))
            paths[d].append(
                _Path(np.concatenate([p.edges[:at], [pick], tail]), np.concatenate([p.before[: at + 1], before]), drawn, value, at + 1)
            )
    for d, i in enumerate(owner):
        threshold = max(p.best()[0] for p in paths[d])
        out[i] = []
        for p in paths[d]:
            log_chance = float(p.before[-1] + net.log[p.edges[-1]])
            inclusion = 1.0 if threshold == -np.inf else float(-np.expm1(-np.exp(min(700.0, log_chance - threshold))))
            out[i].append((_ids(net.piece[p.edges], v), log_chance, p.perturbed, inclusion))


def _ids(pieces: np.ndarray, v: Vocabulary) -> np.ndarray:
    """Ids in order; a character without a piece becomes its bytes' pieces."""
    if pieces.min(initial=0) >= 0:
        return pieces.astype(np.uint32)
    parts, last = [], 0
    for at in np.flatnonzero(pieces < 0):
        parts.append(pieces[last:at])
        raw = chr(-1 - int(pieces[at])).encode("utf-8", "surrogatepass")
        parts.append(np.frombuffer(raw, dtype=np.uint8).astype(np.int64) + v.bytes_at)
        last = at + 1
    return np.concatenate([*parts, pieces[last:]]).astype(np.uint32)


def decode_bytes(ids: np.ndarray, path: str | None = None) -> np.ndarray:
    """UTF-8 bytes of the text of a segmentation, without the mark in front."""
    v = vocabulary(path)
    sizes = v.sizes[ids]
    ends = np.cumsum(sizes)
    at = np.repeat(v.begins[ids] - (ends - sizes), sizes)
    at += np.arange(len(at))
    return v.flat[at][1:]


def decode(ids: np.ndarray, path: str | None = None) -> str:
    """The text of a segmentation, without the mark in front."""
    return decode_bytes(ids, path).tobytes().decode("utf-8", "surrogatepass")


def segmentations(
    docs: DataFrame, *, key: str = "doc_id", text: str = "text", samples: int = SAMPLES, path: str | None = None, ids: bool = False
) -> DataFrame:
    """One row per row and sample: rank from 1, number of pieces, log chance, perturbed value, inclusion
    score, CRC-32 of the ids (little-endian, 32 bits), whether decoding gives the text; ids on request."""
    names = [c.split()[0] for c in OUT.split(", ")]
    types = [pa.int64(), pa.int32(), pa.int64(), pa.float64(), pa.float64(), pa.float64(), pa.int64(), pa.bool_()]
    schema = OUT + (", ids array<int>" if ids else "")

    def run(batches):
        for batch in batches:
            keys, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            at = 0
            while at < len(texts):
                end, chars = at, 0
                while end < len(texts) and (end == at or chars < GROUP_CHARS):
                    chars += len(texts[end] or "")
                    end += 1
                rows = []
                for k, t, found in zip(keys[at:end], texts[at:end], sample(texts[at:end], keys[at:end], samples, path)):
                    whole = (t or "").replace(MARK, " ").encode("utf-8", "surrogatepass")
                    for rank, (got, log, value, share) in enumerate(found, 1):
                        rows.append((k, rank, len(got), log, value, share, zlib.crc32(got.astype("<u4").tobytes()), decode_bytes(got, path).tobytes() == whole, got))
                columns = list(zip(*rows))
                arrays = [pa.array(c, t) for c, t in zip(columns, types)]
                if ids:
                    arrays.append(pa.array([x.astype(np.int32) for x in columns[-1]], pa.list_(pa.int32())))
                yield pa.RecordBatch.from_arrays(arrays, names=names + ["ids"] * ids)
                at = end

    return docs.select(F.col(key).cast("long").alias("doc_id"), F.col(text).alias("text")).mapInArrow(run, schema)


def op9_piece_sampling(spark, sf_dir):
    return segmentations(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"))
