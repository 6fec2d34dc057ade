"""Random numbers that are functions of a key, so that a task run again draws the same ones.

A draw is 52 bits of a SHA-256 digest; one digest gives four. Parts of a key are joined with their lengths, so different
keys never read alike, and null is a part of its own. The secret in a literal shows in plans: where that matters, give
`publish` a secret file instead. Orders and splits, which hide nothing, take `hash52`.
"""

from __future__ import annotations

import math

from pyspark.sql import Column
from pyspark.sql import functions as F

SPAN = float(1 << 52)
#: Draws of a digest, and the hexadecimal digits of each.
EACH, DIGITS = 4, 13


def _plain(part: Column | str | int) -> Column:
    return part.cast("string") if isinstance(part, Column) else F.lit(str(part))


def _key(*parts: Column | str | int) -> Column:
    told = [F.concat(F.length(p).cast("string"), F.lit(":"), p) for p in map(_plain, parts)]
    return F.concat_ws("|", *[F.coalesce(t, F.lit("-")) for t in told])


def hash52(*parts: Column | str | int) -> Column:
    return F.conv(F.substring(F.md5(F.concat_ws("|", *map(_plain, parts))), 1, DIGITS), 16, 10).cast("long")


def _draw(digest: Column, place: Column | int) -> Column:
    """One of the four numbers of a digest, in the open interval (0, 1)."""
    at = place * DIGITS + 1 if isinstance(place, Column) else F.lit(place * DIGITS + 1)
    return (F.conv(F.substring(digest, at, F.lit(DIGITS)), 16, 10).cast("long") + F.lit(0.5)) / F.lit(SPAN)


def uniform(*parts: Column | str | int) -> Column:
    return _draw(F.sha2(_key(*parts), 256), 0)


def uniforms(d: Column, *parts: Column | str | int) -> Column:
    """d of them; part of the key is the number of the digest, from 0."""
    whole = F.transform(F.sequence(F.lit(0), F.floor((d - 1) / EACH).cast("int")), lambda block: F.sha2(_key(*parts, block), 256))
    drawn = F.flatten(F.transform(whole, lambda digest: F.array(*[_draw(digest, k) for k in range(EACH)])))
    return F.slice(drawn, F.lit(1), d)


def laplace_of(u: Column) -> Column:
    """Standard Laplace by the inverse distribution."""
    return -F.signum(u - 0.5) * F.log(1 - 2 * F.abs(u - 0.5))


def exponential_of(u: Column) -> Column:
    return -F.log(u)


def normal_of(u: Column, v: Column) -> Column:
    """Standard normal from two uniforms."""
    return F.sqrt(-2 * F.log(u)) * F.cos(F.lit(2 * math.pi) * v)
