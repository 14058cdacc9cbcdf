"""Reference SQL, assembled from the workloads' facts."""

from __future__ import annotations

from collections.abc import Sequence
from math import prod


def cells_cte(facts: str, dims: Sequence[str]) -> str:
    keys = ", ".join(dims)
    return f"facts AS ({facts}), cells AS (SELECT {keys}, count(*)::DOUBLE AS n FROM facts GROUP BY {keys})"


def codes_cte(dims: Sequence[str], members: Sequence[Sequence | None]) -> str:
    """d0 .. : code and member per dimension; coded: the cells by codes."""
    parts = []
    for i, (d, ms) in enumerate(zip(dims, members)):
        if ms is None:
            parts.append(f"d{i} AS (SELECT member, row_number() OVER (ORDER BY member) - 1 AS code FROM (SELECT DISTINCT {d}::VARCHAR AS member FROM cells))")
        else:
            rows = ", ".join(f"('{m}', {k})" for k, m in enumerate(ms))
            parts.append(f"d{i} AS (SELECT * FROM (VALUES {rows}) AS t(member, code))")
    joins = " ".join(f"JOIN d{i} ON d{i}.member = cells.{d}::VARCHAR" for i, d in enumerate(dims))
    codes = ", ".join(f"d{i}.code AS c{i}" for i in range(len(dims)))
    parts.append(f"coded AS (SELECT {codes}, n FROM cells {joins})")
    return ", ".join(parts)


def em_cte(dims: int, m: int, steps: int, *, seed: int = 42, perturb: float = 0.1) -> str:
    """w{t} (m, w) and p{t}_{d} (code, m, p) for t = 0 .. steps, from the MD5 start."""
    unit = "('0x' || substr(md5('{seed}:{dim}:' || {code} || ':' || m), 1, 8))::BIGINT / 4294967296.0::DOUBLE"
    comps = f"(SELECT range AS m FROM range({m}))"
    noise = unit.format(seed=seed, dim=-1, code="0")
    parts = [f"w0 AS (SELECT m, u / sum(u) OVER () AS w FROM (SELECT m, 1 + {perturb} * {noise} AS u FROM {comps}))"]
    for d in range(dims):
        noise = unit.format(seed=seed, dim=d, code="code")
        parts.append(
            f"p0_{d} AS (SELECT code, m, u / sum(u) OVER (PARTITION BY m) AS p FROM "
            f"(SELECT code, m, 1 + {perturb} * {noise} AS u FROM d{d}, {comps}))"
        )
    keys = ", ".join(f"c{d}" for d in range(dims))
    for t in range(steps):
        parts.append(joint_cte(dims, t))
        parts.append(
            f"r{t} AS (SELECT {keys}, m, n * j / sum(j) OVER (PARTITION BY {keys}) AS r FROM j{t})"
        )
        parts.append(f"w{t + 1} AS (SELECT m, sum(r) / (SELECT sum(n) FROM coded) AS w FROM r{t} GROUP BY m)")
        for d in range(dims):
            parts.append(
                f"p{t + 1}_{d} AS (SELECT d{d}.code, x.m, coalesce(s, 0) / x.t AS p FROM d{d} CROSS JOIN "
                f"(SELECT m, sum(r) AS t FROM r{t} GROUP BY m) x LEFT JOIN "
                f"(SELECT c{d} AS code, m, sum(r) AS s FROM r{t} GROUP BY 1, 2) y ON y.code = d{d}.code AND y.m = x.m)"
            )
    return ", ".join(parts)


def joint_cte(dims: int, t: int) -> str:
    """j{t}: every non-empty cell and component with weight times profiles."""
    keys = ", ".join(f"c{d}" for d in range(dims))
    joins = " ".join(f"JOIN p{t}_{d} ON p{t}_{d}.code = coded.c{d} AND p{t}_{d}.m = w{t}.m" for d in range(dims))
    return f"j{t} AS (SELECT {keys}, n, w{t}.m, w * " + " * ".join(f"p{t}_{d}.p" for d in range(dims)) + f" AS j FROM coded CROSS JOIN w{t} {joins})"


def independence_cte(dims: Sequence[str]) -> str:
    """fitted: non-empty cells with n and expected e under independence; total (t)."""
    parts = ["total AS (SELECT sum(n) AS t, count(*) AS k FROM cells)"]
    parts += [f"m_{d} AS (SELECT {d}, sum(n) AS n_{d} FROM cells GROUP BY 1)" for d in dims]
    e = " * ".join(f"n_{d}" for d in dims)
    joins = " ".join(f"JOIN m_{d} USING ({d})" for d in dims)
    parts.append(f"fitted AS (SELECT cells.*, {e} / pow(t, {len(dims) - 1}) AS e FROM cells {joins} CROSS JOIN total)")
    return ", ".join(parts)


def n_cells(cards: Sequence[int]) -> int:
    return prod(cards)
