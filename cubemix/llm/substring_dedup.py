"""Removal of text that repeats across a corpus, by hashing its lines, paragraphs or sentences.

A text is a row of words.  Units are runs of words, with the white space behind them, that together are the
whole text; with sentences as units a passage is found wherever it stands in a line: a cut falls behind each
sentence end and each comma, behind each line end, and before each capital letter that follows white space.
A unit is normalised (letter case, white space) by what its key is made of: 96 bits over the hashes of its words
in lower case.  Keys are grouped over all documents; the earliest occurrence, by (doc_id, text digest, unit
number), stays, and every other occurrence is a repeat.  Runs of neighbouring repeats with ``min_words`` words or
more go, with their original offsets kept; shorter ones (headings, licence lines, chance sentences) stay.  Units of
fewer than ``UNIT_WORDS`` words repeat by chance: they may stand inside a run but do not count towards its words.

What the units miss (passages inside sentences, prose without capitals or signs, shouted texts) a second pass over
the remaining texts takes, word by word: of every window of ``SPAN`` words that occurs more than once the
earliest occurrence stays, and the words of all others go.  Windows of fewer than ``VARIETY`` different words stay.
First each window names its least hash of ``GRAM`` neighbouring words, one row per named place; only windows whose
named words occur twice are then compared themselves.

A row's rank is one number made of its id and its text's digest: rows that share an id (null ids included) but not
the text are different rows, and no row's repeats are ever applied to another text.  An occurrence that has an
earlier one in its own text is marked where it is found, so the grouping over all documents needs the least rank
and a count only, both summed before the shuffle: a unit that a third of all documents hold costs one row per
task.  The join back to the occurrences is an equi join that adaptive execution splits where one key is hot.  A
document's repeats are gathered by its rank; their number is bounded by its own length.

Defined cases: null text stays null and has no units; empty text has none; rows with equal id and equal text are
one row, so each copy keeps what the first keeps; rows with one id and different texts are ranked by the texts'
digests; null ids come last; ids of other types than integers are ranked by a hash; other columns pass through (one
with the name chosen for ``removed`` is replaced).
"""

from __future__ import annotations

import re
from decimal import Decimal

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from cubemix.llm.common import discard, settle, spare, tidied

LINE, PARAGRAPH, SENTENCE = "line", "paragraph", "sentence"

MIN_WORDS = 30
UNIT_WORDS = 3  # words that a unit needs to count towards a run
SPAN = 50
GRAM = 20
VARIETY = 15
BATCH = 2000  # rows that a task is handed at once

_GAP_LINES = re.compile(r"\n\s{0,9}\n\Z")
_BASES = (0x9E3779B97F4A7C15, 0xD1B54A32D192ED03)
_LETTERS = 0xBF58476D1CE4E5B9
_ROWS, _CHARS = 500, 250_000  # of texts that are worked on at once
_NONE = "array<struct<start:int,end:int>>"
_CASED = 0x1E950  # no letter from here on has another case


class _Letters:
    """What is known of code points: a number for each, equal for both cases of a letter, white space and capitals."""

    def __init__(self):
        code = np.arange(0x110000, dtype=np.uint64)
        self.space, self.capital = np.zeros(len(code), bool), np.zeros(len(code), bool)
        for c in range(_CASED):
            char = chr(c)
            self.space[c], self.capital[c] = char.isspace(), char.isupper()
            code[c] = ord(char.lower()[0])
        number = (code + np.uint64(1)) * np.uint64(_LETTERS)
        self.number = (number ^ (number >> np.uint64(29))) * np.uint64(_BASES[1])


_known: list[_Letters] = []


def _letters() -> _Letters:
    if not _known:
        _known.append(_Letters())
    return _known[0]


class _Powers:
    """Powers of an odd base modulo 2**64, and their inverses."""

    def __init__(self, base: int):
        self.base, self.up, self.down = base, np.ones(1, np.uint64), np.ones(1, np.uint64)

    def upto(self, n: int) -> tuple[np.ndarray, np.ndarray]:
        if len(self.up) < n:
            inverse = pow(self.base, -1, 1 << 64)
            make = lambda b: np.cumprod(np.concatenate([[np.uint64(1)], np.full(2 * n, b, np.uint64)]))
            self.up, self.down = make(self.base), make(inverse)
        return self.up, self.down


_POWERS = [_Powers(b) for b in _BASES]


class Texts:
    """Some texts side by side: their words are numbered on through all of them; text i has the words from
    ``bounds[i]`` up to ``bounds[i + 1]``.  Case is that of single code points."""

    def __init__(self, texts: list[str | None]):
        texts = [t or "" for t in texts]
        known = _letters()
        self.whole = "".join(texts)
        codes = np.frombuffer(self.whole.encode("utf-32-le", "surrogatepass"), np.uint32)
        self.bases = np.concatenate([[0], np.cumsum([len(t) for t in texts])]).astype(np.int64)
        black = ~known.space[codes]
        edge = np.zeros(len(codes) + 1, bool)  # where texts start
        edge[self.bases] = True
        begins, ends = black.copy(), black.copy()
        begins[1:] &= ~black[:-1] | edge[1:-1]
        ends[:-1] &= ~black[1:] | edge[1:-1]
        self.begins, self.ends = np.flatnonzero(begins), np.flatnonzero(ends) + 1
        self.n = len(self.begins)
        self.bounds = np.searchsorted(self.begins, self.bases)
        first = self.begins == self.bases[np.searchsorted(self.bases, self.begins, "right") - 1]
        before = codes[self.begins - 1]  # the last white space before a word
        self.line = ~first & (before == 10)
        self.gap = ~first & ((before == 32) | (before == 9))
        self.capital = known.capital[codes[self.begins]]
        self.stop = np.zeros(self.n, bool)
        last = codes[self.ends[:-1] - 1]
        signs = (last == 46) | (last == 33) | (last == 63) | (last == 44)
        self.stop[1:] = signs & (self.begins[1:] - self.ends[:-1] == 1)
        self.stop[self.bounds[:-1][self.bounds[:-1] < self.n]] = False
        up, down = _POWERS[0].upto(len(codes) + 1)
        sums = np.concatenate([[np.uint64(0)], np.cumsum(known.number[codes] * up[: len(codes)])])
        words = (sums[self.ends] - sums[self.begins]) * down[self.begins]
        words = (words ^ (words >> np.uint64(31))) * np.uint64(_LETTERS)
        self.words = words ^ (words >> np.uint64(27))
        self._sums: dict[int, np.ndarray] = {}

    def text_of(self, places: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.bounds, places, "right") - 1

    def keys(self, starts: np.ndarray, ends: np.ndarray, which: int = 0) -> np.ndarray:
        """One number per range of words."""
        up, down = _POWERS[which].upto(self.n + 1)
        if which not in self._sums:
            self._sums[which] = np.concatenate([[np.uint64(0)], np.cumsum(self.words * up[: self.n])])
        sums = self._sums[which]
        return (sums[ends] - sums[starts]) * down[starts]

    def pair(self, starts: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Keys of 96 bits."""
        second = (self.keys(starts, ends, 1) >> np.uint64(32)).astype(np.uint32).view(np.int32)
        return self.keys(starts, ends).view(np.int64), second

    def cuts(self, kind: str) -> np.ndarray:
        """The words before which a unit ends."""
        if kind == SENTENCE:
            return self.line | self.stop | (self.gap & self.capital)
        cut = self.line.copy()
        if kind == PARAGRAPH:
            for j in np.flatnonzero(cut):
                lo = max(self.bases[np.searchsorted(self.bases, self.begins[j], "right") - 1], self.begins[j] - 11)
                cut[j] = bool(_GAP_LINES.search(self.whole[lo : self.begins[j]]))
        return cut

    def starts(self, kind: str) -> np.ndarray:
        """The words that units start with."""
        cut = self.cuts(kind)
        cut[self.bounds[:-1][self.bounds[:-1] < self.bounds[1:]]] = True
        return np.flatnonzero(cut)

    def offsets(self, i: int, kind: str | None = None) -> np.ndarray:
        """Where the words of text i start, in code points, and where the text ends.  A first unit that no cut
        divides from white space before it starts with that."""
        lo, hi = self.bounds[i], self.bounds[i + 1]
        out = np.append(self.begins[lo:hi], self.bases[i + 1]) - self.bases[i]
        if kind and hi > lo and not self.cuts(kind)[lo]:
            out[0] = 0
        return out


def _groups(column):
    """The texts of an Arrow column in groups of bounded size: first row and texts."""
    at, held, size = 0, [], 0
    for i, text in enumerate(column):
        held.append(text.as_py())
        size += len(held[-1] or "")
        if len(held) >= _ROWS or size >= _CHARS:
            yield at, Texts(held)
            at, held, size = i + 1, [], 0
    if held:
        yield at, Texts(held)


def _seen_before(text: np.ndarray, h: np.ndarray, g: np.ndarray) -> np.ndarray:
    """Whether the same key stands earlier in the same text; rows come in order."""
    order = np.lexsort((g, h, text))  # stable: equal keys stay in order
    t, a, b = text[order], h[order], g[order]
    again = np.zeros(len(text), bool)
    again[order[1:]] = (t[1:] == t[:-1]) & (a[1:] == a[:-1]) & (b[1:] == b[:-1])
    return again


def _rows(ranks, rows, h, g, at, again):
    return pa.RecordBatch.from_arrays(
        [ranks.take(pa.array(rows, pa.int64())), pa.array(h, pa.int64()), pa.array(g, pa.int32()), pa.array(at, pa.int32()), pa.array(again)],
        names=["r", "h", "g", "at", "again"],
    )


_FOUND = "r decimal(38,0), h long, g int, at int, again boolean"


def _units(kind: str):
    """r, text -> r, key, number and ``again`` of each unit."""

    def run(batches):
        for batch in batches:
            for first, texts in _groups(batch.column(1)):
                starts = texts.starts(kind)
                if not len(starts):
                    continue
                rows = texts.text_of(starts)
                begin = np.flatnonzero(np.concatenate([[True], rows[1:] != rows[:-1]]))
                at = np.arange(len(rows)) - np.repeat(begin, np.diff(np.append(begin, len(rows))))
                h, g = texts.pair(starts, np.append(starts[1:], texts.n))
                yield _rows(batch.column(0), first + rows, h, g, at, _seen_before(rows, h, g))

    return run


def _named(texts: Texts) -> tuple[np.ndarray, np.ndarray]:
    """The first words of the windows with enough different words, and the place of the least gram of each."""
    n = texts.n - SPAN + 1
    if n < 1:
        return np.zeros(0, np.int64), np.zeros(0, np.int64)
    order = np.argsort(texts.words, kind="stable")
    same = texts.words[order[1:]] == texts.words[order[:-1]]
    gap = np.full(texts.n, 255, np.uint8)  # words back to the last equal one; windows never leave their text
    gap[order[1:][same]] = np.minimum(order[1:][same] - order[:-1][same], 255)
    different = np.zeros(n, np.uint8)
    for o in range(SPAN):
        different += gap[o : o + n] > o
    inside = np.zeros(texts.n, bool)
    for lo, hi in zip(texts.bounds[:-1], texts.bounds[1:]):
        inside[lo : max(lo, hi - SPAN + 1)] = True
    starts = np.flatnonzero(inside[:n] & (different >= VARIETY))
    places = np.arange(texts.n - GRAM + 1)
    low = np.uint64(0xFFFF)
    least = (texts.keys(places, places + GRAM) & ~low) | (places.astype(np.uint64) & low)
    reach, width = SPAN - GRAM + 1, 1
    while 2 * width <= reach:
        least = np.minimum(least[:-width], least[width:])
        width *= 2
    least = np.minimum(least[:n], least[reach - width : reach - width + n])[starts]
    back = (least & low).astype(np.int64)
    return starts, starts + ((back - starts) & 0xFFFF)


def _places(batches):
    """r, text -> the named places of each text, by their grams."""
    for batch in batches:
        for first, texts in _groups(batch.column(1)):
            places = np.unique(_named(texts)[1])
            if not len(places):
                continue
            rows = texts.text_of(places)
            h, g = texts.pair(places, places + GRAM)
            yield _rows(batch.column(0), first + rows, h, g, places - texts.bounds[rows], _seen_before(rows, h, g))


def _windows(batches):
    """r, text, places -> the windows of each text that name one of the places."""
    for batch in batches:
        for first, texts in _groups(batch.column(1)):
            given = np.zeros(texts.n + 1, bool)
            for i in range(len(texts.bounds) - 1):
                given[texts.bounds[i] + batch.column(2)[first + i].values.to_numpy()] = True
            starts, named = _named(texts)
            starts = starts[given[named]]
            rows = texts.text_of(starts)
            h, g = texts.pair(starts, starts + SPAN)
            yield _rows(batch.column(0), first + rows, h, g, starts - texts.bounds[rows], _seen_before(rows, h, g))


def _repeats(found: DataFrame, *, name: str, first_too: bool = False) -> tuple[DataFrame, DataFrame]:
    """r, places: the occurrences of what occurs more than once, without the earliest one or with it; and the
    written table that they come from."""
    first = settle(  # written, so that both sides of the join are shuffled and a hot key can be split
        found.groupBy("h", "g").agg(F.min("r").alias("lo"), F.count(F.lit(1)).alias("n")).where("n > 1").select("h", "g", "lo"), name=name, batch=BATCH
    )
    both = found.join(first.hint("merge"), ["h", "g"])
    if not first_too:
        both = both.where("again OR r != lo")
    return both.groupBy("r").agg(F.collect_set("at").alias("places")), first


def _rank(docs: DataFrame, key: str, text: str) -> Column:
    """One number per row, by id and then the text's digest."""
    whole = isinstance(docs.schema[key].dataType, (T.ByteType, T.ShortType, T.IntegerType, T.LongType))
    k = F.coalesce(F.col(key).cast("long"), F.lit((1 << 63) - 1)) if whole else F.lit(0).cast("long")
    digest = F.xxhash64(key, text).bitwiseAND(F.lit((1 << 61) - 1))
    return (k.cast("decimal(20,0)") * F.lit(Decimal(1 << 61)).cast("decimal(19,0)") + digest.cast("decimal(19,0)")).cast("decimal(38,0)")


def _unit_cuts(kind: str, min_words: int):
    def cuts(texts: Texts, i: int, units: np.ndarray) -> list[tuple[int, int]]:
        """The code points of the runs of the given units of text i that have words enough."""
        offsets = texts.offsets(i, kind)
        lo, hi = texts.bounds[i], texts.bounds[i + 1]
        starts = texts.starts(kind)
        starts = np.append(starts[(starts >= lo) & (starts < hi)] - lo, hi - lo)
        words = np.diff(starts)
        words = np.where(words >= UNIT_WORDS, words, 0)
        out, units = [], np.sort(units)
        for run in np.split(units, np.flatnonzero(np.diff(units) > 1) + 1):
            if len(run) and words[run].sum() >= min_words:
                out.append((int(offsets[starts[run[0]]]), int(offsets[starts[run[-1] + 1]])))
        return out

    return cuts


def _window_cuts(texts: Texts, i: int, places: np.ndarray) -> list[tuple[int, int]]:
    offsets = texts.offsets(i)
    return [(int(offsets[p]), int(offsets[p + SPAN])) for p in np.sort(places)]


def _merged(spans: list[tuple[int, int]]) -> list[list[int]]:
    out: list[list[int]] = []
    for lo, hi in sorted(spans):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return out


def _before(cuts: list[list[int]], earlier: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Cuts of a text from which ``earlier`` went before, as offsets of the original text."""
    out, gone, at = [], 0, 0
    for lo, hi in cuts:
        while at < len(earlier) and earlier[at][0] - gone <= lo:
            gone += earlier[at][1] - earlier[at][0]
            at += 1
        start = lo + gone
        while at < len(earlier) and earlier[at][0] - gone < hi:
            gone += earlier[at][1] - earlier[at][0]
            at += 1
        out.append((start, hi + gone))
    return out


def _without(docs: DataFrame, lost: DataFrame, cuts, *, rank: str, text: str, removed: str) -> DataFrame:
    """``docs`` without what ``cuts`` makes of the places of ``lost``; their offsets join ``removed``."""
    there = lost.select(F.col("r").alias(lost_r := spare(docs, "lost")), F.col("places").alias(places := spare(docs, "places")))
    both = docs.join(there, F.col(rank) == F.col(lost_r), "left").select(*docs.columns, places)
    names = docs.columns
    at, gone, last = names.index(text), names.index(removed), len(names)

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, _ROWS):
                part = batch.slice(i, _ROWS)
                texts, spans = part.column(at).to_pylist(), part.column(gone).to_pylist()
                hit = [j for j, p in enumerate(part.column(last)) if p.is_valid]
                for j in hit:
                    mine = _merged(cuts(Texts([texts[j]]), 0, part.column(last)[j].values.to_numpy()))
                    earlier = [(s["start"], s["end"]) for s in spans[j]]
                    spans[j] = [{"start": lo, "end": hi} for lo, hi in _merged(_before(mine, earlier) + earlier)]
                    ends = [0, *[c[1] for c in mine]]
                    texts[j] = "".join(texts[j][a:b] for a, b in zip(ends, [*[c[0] for c in mine], len(texts[j])]))
                columns = part.columns[:last]
                if hit:
                    columns[at] = pa.array(texts, part.schema.field(at).type)
                    columns[gone] = pa.array(spans, part.schema.field(gone).type)
                yield pa.RecordBatch.from_arrays(columns, names=names)

    return both.mapInArrow(tidied(run), docs.schema)


def dedup(
    docs: DataFrame,
    *,
    key: str = "doc_id",
    text: str = "text",
    pattern: str = SENTENCE,
    min_words: int = MIN_WORDS,
    removed: str = "removed",
) -> DataFrame:
    """``docs`` without repeated runs of units and repeated windows of words; the column ``removed`` lists
    their code point offsets in the original text as array<struct<start, end>>."""
    kept = [c for c in docs.columns if c.lower() != removed.lower()]
    rank = spare(docs, "rank", removed)
    ranked = docs.select(*kept, F.expr(f"cast(array() as {_NONE})").alias(removed), _rank(docs, key, text).alias(rank))
    pair = lambda df: df.select(F.col(rank).alias("r"), F.col(text).alias("t"))
    marks, first = _repeats(pair(ranked).mapInArrow(tidied(_units(pattern)), _FOUND), name="first")
    rough = settle(
        _without(ranked, marks, _unit_cuts(pattern, min_words), rank=rank, text=text, removed=removed), name="rough", codec="zstd", batch=BATCH
    )
    discard(first)
    named = settle(pair(rough).mapInArrow(tidied(_places), _FOUND), name="places", batch=BATCH)
    twice, grams = _repeats(named, name="grams", first_too=True)
    windows = settle(
        pair(rough).join(twice.withColumnRenamed("r", "p"), F.col("r") == F.col("p")).select("r", "t", "places").mapInArrow(tidied(_windows), _FOUND),
        name="windows",
        batch=BATCH,
    )
    discard(named, grams)
    lost, _ = _repeats(windows, name="spans")
    return _without(rough, lost, _window_cuts, rank=rank, text=text, removed=removed).select(*kept, removed)


def op7_substring_dedup(spark, sf_dir):
    """One row per document: its text without repeated passages, and where they stood."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return dedup(docs).select(
        "doc_id",
        F.size("removed").cast("long").alias("n_removed"),
        F.aggregate("removed", F.lit(0), lambda a, s: a + s["end"] - s["start"]).cast("long").alias("removed_chars"),
        F.array_join(F.transform("removed", lambda s: F.concat_ws(":", s["start"], s["end"])), ",").alias("removed"),
        "text",
    )
