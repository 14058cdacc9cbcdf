"""Secret scan with DataFrame functions alone.

Three fixed patterns give the base spans.  The entropy scan adds spans: in every run of a character
class a window of ``WINDOW`` characters slides on by one; the counts of the class's characters are
updated by the entering and the leaving character, and so is ``sum(c * log2 c)``, from which the
window's Shannon entropy follows.  Windows at or above the class's threshold are merged into one span
from the first to the last such window, unless an allow-list pattern suppresses the candidate.  A span of
upper-case hex goes on to its run's end, as does every entropy span that ``redact`` masks, since the rest of the run
is the same secret; listed base64 spans end with their last window, as in the reference SQL.

Entropy is compared in whole thousandths (``SUM_LIMIT``), so every engine reaches the same decision.

Defined cases: null or empty text has no spans; rows are independent, so repeated rows give repeated
results; positions count code points, ends are exclusive; other columns of the input are kept by
``scan`` under their own names (its two result columns, whose names can be chosen, replace columns of the
same name) and by ``redact`` without exception.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cubemix.llm.common import let, spare

# The base patterns and their least lengths.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ASSIGN_VALUE = 6
ACCESS = r"AKIA[A-Z0-9]{16,}"
HEX = r"[0-9a-f]{24,}"

KINDS = ("assign", "access", "hex", "entropy_hex", "entropy_base64")

WINDOW = 20
#: round(1000 * c * log2 c) for counts 0 .. WINDOW
CLOG = [round(1000 * c * math.log2(c)) if c else 0 for c in range(WINDOW + 1)]


@dataclass(frozen=True)
class CharClass:
    kind: str
    alphabet: str
    run: str
    least_millibits: int

    @property
    def sum_limit(self) -> int:
        """Largest sum of CLOG over a window whose entropy still reaches the threshold."""
        return CLOG[WINDOW] - WINDOW * self.least_millibits


CLASSES = (
    CharClass("entropy_hex", "0123456789ABCDEF", r"(?<![A-Za-z0-9])[0-9A-F]{20,}(?![A-Za-z0-9])", 2900),
    CharClass(
        "entropy_base64",
        "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_-=",
        r"[A-Za-z0-9+/_=-]{20,}",
        3600,
    ),
)

#: A candidate is left alone if one of these holds for all of it or for a part of it.
ALLOW = (
    r"^[A-Za-z][a-z]*$",  # one word
    r"^[A-Z]+$",
    r"^[A-Za-z]+([-_/=+][A-Za-z]+)+[-_/=+]?$",  # words joined by signs
    r"^[0-9+/_=-]+$",  # numbers, dates, rules
    r"^[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}$",
    r"(?i)example|sample|placeholder|dummy|changeme|redacted|xxxx",
    r"(?i)abcdefgh|0123456789|qwertyui",
)


def _located(text: Column, pattern: str) -> Column:
    """array<struct<start, hit>> of the leftmost non-overlapping matches: the gaps between them, which
    ``split`` gives, and the matches themselves add up to the offsets."""
    hits = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    gaps = F.split(text, pattern, -1)
    empty = F.expr("cast(array() as array<struct<start:int,hit:string>>)")
    walked = F.aggregate(
        F.arrays_zip(hits.alias("hit"), F.slice(gaps, F.lit(1), F.size(hits)).alias("gap")),
        F.struct(F.lit(0).alias("at"), empty.alias("found")),
        lambda st, x: F.struct(
            (st["at"] + F.length(x["gap"]) + F.length(x["hit"])).cast("int").alias("at"),
            F.concat(
                st["found"],
                F.array(F.struct((st["at"] + F.length(x["gap"])).cast("int").alias("start"), x["hit"].alias("hit"))),
            ).alias("found"),
        ),
        lambda st: st["found"],
    )
    return F.when(text.rlike(pattern), walked).otherwise(empty)


def _span(kind: str, start: Column, end: Column) -> Column:
    return F.struct(
        start.cast("int").alias("start"),
        F.lit(KINDS.index(kind)).cast("int").alias("kind"),
        end.cast("int").alias("end"),
    )


def base_spans(text: Column) -> Column:
    assign = F.transform(
        F.filter(
            _located(text, ASSIGN), lambda x: F.length(F.regexp_extract(x["hit"], ASSIGN, 2)) >= F.lit(ASSIGN_VALUE)
        ),
        lambda x: _span("assign", x["start"], x["start"] + F.length(x["hit"])),
    )
    access = F.transform(
        _located(text, ACCESS), lambda x: _span("access", x["start"], x["start"] + F.length(x["hit"]))
    )
    hexes = F.transform(_located(text, HEX), lambda x: _span("hex", x["start"], x["start"] + F.length(x["hit"])))
    return F.array_sort(F.concat(assign, access, hexes))


def _hot_range(chars: Column, cls: CharClass) -> Column:
    """struct<first, last> of the windows of ``chars`` whose entropy reaches the threshold; nulls if none."""
    table = F.array(*[F.lit(v) for v in CLOG])
    letters = F.lit(cls.alphabet)

    def place(i: Column) -> Column:
        return F.position(F.get(chars, i), letters)

    zero = F.struct(
        F.array_repeat(F.lit(0), len(cls.alphabet)).alias("counts"),
        F.lit(0).alias("total"),
        F.lit(None).cast("int").alias("first"),
        F.lit(None).cast("int").alias("last"),
    )

    def step(st: Column, i: Column) -> Column:
        enter = place(i)
        leave = F.when(i >= WINDOW, place(i - WINDOW)).otherwise(F.lit(0))
        held, gone = F.get(st["counts"], enter - 1), F.get(st["counts"], leave - 1)
        change = (
            F.when(enter == leave, F.lit(0))
            .otherwise(
                F.get(table, held + 1)
                - F.get(table, held)
                + F.when(leave > 0, F.get(table, gone - 1) - F.get(table, gone)).otherwise(F.lit(0))
            )
            .cast("int")
        )
        counts = F.transform(
            st["counts"],
            lambda v, k: (v + (k + 1 == enter).cast("int") - (k + 1 == leave).cast("int")).cast("int"),
        )
        total = (st["total"] + change).cast("int")
        hot = (i >= WINDOW - 1) & (total <= F.lit(cls.sum_limit))
        return F.struct(
            counts.alias("counts"),
            total.alias("total"),
            F.when(hot & st["first"].isNull(), (i - WINDOW + 1).cast("int")).otherwise(st["first"]).alias("first"),
            F.when(hot, (i + 1).cast("int")).otherwise(st["last"]).alias("last"),
        )

    return F.aggregate(
        F.sequence(F.lit(0), F.size(chars) - 1),
        zero,
        step,
        lambda st: F.struct(st["first"].alias("first"), st["last"].alias("last")),
    )


def entropy_spans(text: Column, cls: CharClass, allow: tuple[str, ...] = ALLOW, *, whole: bool = False) -> Column:
    """``whole``: each span goes on to the end of its run, not to the end of its last window."""

    def suspicious(x: Column) -> Column:
        calm = F.lit(False)
        for pattern in allow:
            calm = calm | x["hit"].rlike(pattern)
        return ~calm

    ranged = F.transform(
        F.filter(_located(text, cls.run), suspicious),
        lambda x: F.struct(x["start"].alias("start"), F.length(x["hit"]).alias("size"), let(F.split(x["hit"], ""), lambda chars: _hot_range(chars, cls)).alias("hot")),
    )
    return F.transform(
        F.filter(ranged, lambda x: x["hot"]["first"].isNotNull()),
        lambda x: _span(cls.kind, x["start"] + x["hot"]["first"], x["start"] + (x["size"] if whole else x["hot"]["last"])),
    )


def joined(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(
        F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"], s["end"])), ","
    )


def scan(
    docs: DataFrame, *, text: str = "text", allow: tuple[str, ...] = ALLOW, base: str = "base", found: str = "found"
) -> DataFrame:
    """``docs`` with two columns more, arrays of struct<start, kind, end> by start and kind: the base spans
    and all spans.  An entropy span that lies within a base span is the same secret and is not listed again; one that
    goes beyond it holds more of a secret and is."""
    whole = F.coalesce(F.col(text), F.lit(""))
    extra = spare(docs, "extra", base, found)
    out = docs.withColumn(base, base_spans(whole))
    out = out.withColumn(extra, F.concat(*[entropy_spans(whole, cls, allow, whole=cls.kind == "entropy_hex") for cls in CLASSES]))
    fresh = F.filter(extra, lambda e: ~F.exists(base, lambda b: (b["start"] <= e["start"]) & (e["end"] <= b["end"])))
    return out.withColumn(found, F.array_sort(F.concat(F.col(base), fresh))).drop(extra)


def redact(docs: DataFrame, *, text: str = "text", mask: str = "[SECRET]") -> DataFrame:
    """``docs`` with every found span of ``text`` replaced by ``mask``; texts without spans stay as they are."""
    whole = F.coalesce(F.col(text), F.lit(""))
    spans = F.concat(base_spans(whole), *[entropy_spans(whole, cls, whole=True) for cls in CLASSES])
    all_ = spare(docs, "found")
    found = docs.withColumn(all_, F.array_sort(spans))
    rebuilt = F.aggregate(
        all_,
        F.struct(F.lit(0).alias("at"), F.lit("").alias("out")),
        lambda st, s: F.struct(
            F.greatest(st["at"], s["end"]).cast("int").alias("at"),
            F.when(
                s["start"] >= st["at"],
                F.concat(st["out"], F.substring(whole, st["at"] + 1, s["start"] - st["at"]), F.lit(mask)),
            )
            .otherwise(st["out"])
            .alias("out"),
        ),
        lambda st: F.concat(st["out"], F.substring(whole, st["at"] + 1, F.length(whole))),
    )
    cleaned = F.when(F.size(all_) > 0, rebuilt).otherwise(F.col(text))
    return found.withColumn(text, cleaned).select(*docs.columns)


def op1_secrets(spark, sf_dir):
    """One row per document: counts of the base kinds, their digest, and all spans."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")

    def count(kind: str) -> Column:
        return F.size(F.filter("base", lambda s: s["kind"] == KINDS.index(kind))).cast("long")

    return scan(docs).select(
        "doc_id",
        count("assign").alias("n_assign"),
        count("access").alias("n_access"),
        count("hex").alias("n_hex"),
        F.sha2(joined(F.col("base")).cast("binary"), 256).alias("base_sha256"),
        joined(F.col("found")).alias("spans"),
    )
