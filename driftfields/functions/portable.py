"""Column functions that have an exact SQL twin: hashes, noise, planted fields."""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F


def h32(key: Column, salt: str) -> Column:
    """The first 32 bits of md5(key:salt)."""
    return F.conv(F.substring(F.md5(F.concat_ws(":", key.cast("string"), F.lit(salt)).cast("binary")), 1, 8), 16, 10).cast("long")


def unit(key: Column, salt: str) -> Column:
    """A uniform value in (0, 1)."""
    return (h32(key, salt).cast("double") + 0.5) / F.lit(4294967296.0)


def gauss(key: Column, salt: str) -> Column:
    """A standard normal value."""
    return F.sqrt(-2 * F.ln(unit(key, salt + "a"))) * F.cos(F.lit(2 * math.pi) * unit(key, salt + "b"))


def sql_unit(key: str, salt: str) -> str:
    return f"((('0x' || substr(md5({key} || ':{salt}'), 1, 8))::BIGINT)::DOUBLE + 0.5) / 4294967296.0"


def sql_gauss(key: str, salt: str) -> str:
    return f"(sqrt(-2 * ln({sql_unit(key, salt + 'a')})) * cos({2 * math.pi!r} * ({sql_unit(key, salt + 'b')})))"


#: Planted one-dimensional fields on (0, 1): amplitude, cycles, phase.
WAVES = ((4.0, 1.0, 0.0), (4.0, 1.0, math.pi), (5.0, 0.5, 1.0), (4.0, 2.0, 0.5))

#: Planted flows on (-1, 1)^2: constant, x1 and x2 coefficients of each output.
FLOWS = (
    (2, 0, 0, 0, 0, 0), (-2, 0, 0, 0, 0, 0), (0, 0, 0, 2, 0, 0), (0, 0, 0, -2, 0, 0), (0, 0, 2, 0, -2, 0), (0, 0, -2, 0, 2, 0),
    (0, 2, 0, 0, 0, 2), (0, -2, 0, 0, 0, -2), (0, 0, 2, 0, 2, 0), (0, 2, 0, 0, 0, -2), (1, 0, 2, 0, 0, 0), (0, 0, 0, 1, 2, 0),
)


def wave(state: Column, x: Column) -> Column:
    out = None
    for k, (a, w, p) in enumerate(WAVES):
        v = F.lit(a) * F.sin(F.lit(2 * math.pi * w) * x + F.lit(p))
        out = F.when(state == k, v) if out is None else out.when(state == k, v)
    return out


def sql_wave(state: str, x: str) -> str:
    rows = " ".join(f"WHEN {k} THEN {a!r} * sin({2 * math.pi * w!r} * {x} + {p!r})" for k, (a, w, p) in enumerate(WAVES))
    return f"(CASE {state} {rows} END)"


def flow(state: Column, x1: Column, x2: Column, output: int) -> Column:
    out = None
    for k, c in enumerate(FLOWS):
        a, b, d = (float(v) for v in c[3 * output : 3 * output + 3])
        v = F.lit(a) + F.lit(b) * x1 + F.lit(d) * x2
        out = F.when(state == k, v) if out is None else out.when(state == k, v)
    return out


def sql_flow(state: str, x1: str, x2: str, output: int) -> str:
    rows = " ".join("WHEN {} THEN {!r} + {!r} * {} + {!r} * {}".format(k, float(c[3 * output]), float(c[3 * output + 1]), x1, float(c[3 * output + 2]), x2) for k, c in enumerate(FLOWS))
    return f"(CASE {state} {rows} END)"
