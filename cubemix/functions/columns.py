"""Column expressions shared by the operators; all of them compile to built-in functions."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column
from pyspark.sql import functions as F

NULL_MEMBER = "∅"


def xlogx(n: Column | str) -> Column:
    """n ln n, and 0 at 0."""
    n = F.col(n) if isinstance(n, str) else n
    return F.when(n > 0, n * F.log(n)).otherwise(F.lit(0.0))


def deviance_term(n: Column | str, e: Column | str) -> Column:
    """n ln(n / e), 0 where n is 0, and infinite where a model rules out what was counted."""
    n = F.col(n) if isinstance(n, str) else n
    e = F.col(e) if isinstance(e, str) else e
    ratio = n / F.when(e > 0, e)
    return F.when(n > 0, n * F.when(e > 0, F.log(ratio)).otherwise(F.lit(float("inf")))).otherwise(F.lit(0.0))


def band(value: Column | str, edges: Sequence[float], labels: Sequence | None = None) -> Column:
    """Number (or label) of the band: the first edge that ``value`` does not exceed; the last band is open."""
    value = F.col(value) if isinstance(value, str) else value
    labels = list(range(len(edges) + 1)) if labels is None else labels
    out = None
    for edge, label in zip(edges, labels):
        out = (F if out is None else out).when(value <= F.lit(edge), F.lit(label))
    return out.when(value.isNotNull(), F.lit(labels[-1]))


def equal_bands(value: Column | str, low: float, width: float, count: int) -> Column:
    """Number of an equal-width band, clamped to 0 .. count - 1."""
    value = F.col(value) if isinstance(value, str) else value
    return F.least(F.greatest(F.floor((value - low) / width), F.lit(0)), F.lit(count - 1)).cast("int")


def any_member(column: Column) -> Column:
    """A member as text, with null as a member of its own."""
    return F.coalesce(column.cast("string"), F.lit(NULL_MEMBER))


def ranges(codes: Sequence[int]) -> str:
    """Numbers with runs shortened: [1, 2, 3, 6] gives "1-3, 6"."""
    out: list[list[int]] = []
    for c in sorted(codes):
        if out and c == out[-1][1] + 1:
            out[-1][1] = c
        else:
            out.append([c, c])
    return ", ".join(str(a) if a == b else f"{a}-{b}" for a, b in out)
