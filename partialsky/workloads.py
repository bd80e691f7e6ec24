"""Experiment data from lineitem keys: plain integer arithmetic, so that every engine derives the same rows."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from partialsky.domains.order import PoDomain, retained, subset_lattice
from partialsky.spec import SkylineSpec, po, to

DOMAIN = 10_000


def key() -> Column:
    return F.col("l_orderkey") * 131 + F.col("l_linenumber") * 17 + F.col("l_partkey") * 7 + F.col("l_suppkey")


def uniform(x: Column, c: int, domain: int = DOMAIN) -> Column:
    """A value in 0..domain-1; products stay below 2**63."""
    return ((x * c % 1000003) * ((x + c) % 999983)) % 1000033 % domain


def constant(i: int) -> int:
    """For t_i."""
    return 101 if i == 1 else 100 + 37 * i


def coordinates(x: Column, m: int, dist: str, domain: int = DOMAIN) -> list[Column]:
    """independent; or anti: t1 alone, the others share what a near-constant total leaves (for m = 2: t2 mirrors t1)."""
    u = [uniform(x, constant(i), domain) for i in range(1, m + 1)]
    if dist == "independent" or m == 1:
        return u
    if dist != "anti":
        raise ValueError(f"unknown distribution {dist!r}")
    top = domain - 1
    noise = lambda v: v % 2001 - 1000
    if m == 2:
        return [u[0], F.greatest(F.lit(0), F.least(F.lit(top), top - u[0] + noise(u[1])))]
    # shares of a total near top * m / 2: each free coordinate takes a part, the last one the rest
    rest = F.lit(top * m // 2) - sum(u[:-1], F.lit(0)) + noise(u[-1])
    return [*u[:-1], F.greatest(F.lit(0), F.least(F.lit(top), rest))]


def synthetic(lineitem: DataFrame, m: int = 2, k: int = 2, dist: str = "independent", h: int = 8, d: float = 1.0, domain: int = DOMAIN) -> DataFrame:
    """t1..tm and m1..mk (sets as bit masks, retained ones only)."""
    x = key()
    out = [c.cast("long").alias(f"t{i}") for i, c in enumerate(coordinates(x, m, dist, domain), 1)]
    kept = retained(h, d)
    for j in range(1, k + 1):
        u = uniform(x, 7001 + 997 * (j - 1)) % (1 << h if d >= 1 else len(kept))
        out.append((u if d >= 1 else F.element_at(F.array(*(F.lit(s) for s in kept)), (u + 1).cast("int"))).cast("long").alias(f"m{j}"))
    return lineitem.select(*out)


def lattice(h: int, d: float = 1.0) -> PoDomain:
    return subset_lattice(h, d, prefer="subset")


def synthetic_spec(m: int, k: int, h: int, d: float = 1.0, **how) -> SkylineSpec:
    order = lattice(h, d)
    return SkylineSpec([*(to(f"t{i}") for i in range(1, m + 1)), *(po(f"m{j}", order) for j in range(1, k + 1))], **how)


def sql(m: int, k: int, dist: str, h: int, domain: int = DOMAIN, d: float = 1.0) -> str:
    """The same rows by SQL."""
    u = lambda c, n: f"((x * {c} % 1000003) * ((x + {c}) % 999983)) % 1000033 % {n}"
    cols = [f"{u(constant(i), domain)} AS t{i}" for i in range(1, m + 1)]
    if dist == "anti" and m > 2:
        rest = f"{(domain - 1) * m // 2} - " + " - ".join(u(constant(i), domain) for i in range(1, m)) + f" + {u(constant(m), domain)} % 2001 - 1000"
        cols[-1] = f"greatest(0, least({domain - 1}, {rest})) AS t{m}"
    elif dist == "anti" and m == 2:
        cols[1] = f"greatest(0, least({domain - 1}, {domain - 1} - {u(constant(1), domain)} + {u(constant(2), domain)} % 2001 - 1000)) AS t2"
    kept = retained(h, d)
    pick = lambda x: f"{x} % {1 << h}" if d >= 1 else f"[{', '.join(map(str, kept))}][({x} % {len(kept)} + 1)::INT]::BIGINT"
    cols += [f"{pick(u(7001 + 997 * (j - 1), DOMAIN))} AS m{j}" for j in range(1, k + 1)]
    return f"SELECT {', '.join(cols)} FROM (SELECT l_orderkey * 131 + l_linenumber * 17 + l_partkey * 7 + l_suppkey AS x FROM lineitem)"


#: Swept values and defaults of the experiments; N as shares of a full table.
SWEEPS = {"N": (0.01, 0.05, 0.1, 0.5, 1.0), "to": (2, 3, 4), "po": (1, 2), "h": (2, 4, 6, 8, 10), "d": (0.2, 0.4, 0.6, 0.8, 1.0)}
STATIC = {"m": 2, "k": 2, "h": 8, "d": 0.8}
DYNAMIC = {"m": 3, "k": 1, "h": 6, "d": 0.8}
