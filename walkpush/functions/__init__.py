"""Column functions."""

from __future__ import annotations

from pyspark.sql import Column, functions as F


def uniform(seed: int, purpose: str, *parts: Column, rng: str = "md5") -> Column:
    """A number in [0, 1) that is a function of its arguments alone.

    md5 can be repeated by any SQL engine; xxhash64 is the fast one.
    """
    if rng == "xxhash64":
        return F.shiftrightunsigned(F.xxhash64(F.lit(seed), F.lit(purpose), *parts), 12) / F.lit(float(1 << 52))
    text = F.concat_ws("|", F.lit(str(seed)), F.lit(purpose), *[p.cast("string") for p in parts])
    return F.conv(F.substring(F.md5(text), 1, 13), 16, 10).cast("double") / F.lit(float(1 << 52))


def guarded_ceil(x: Column) -> Column:
    """Ceiling that forgives rounding noise above an integer."""
    return F.ceil(x - F.lit(1e-9))


def rounded(x: Column) -> Column:
    return F.round(x, 9)


def seconds(c: str | Column) -> Column:
    """Whole seconds since 1970 of a timestamp without zone, whatever the session's zone."""
    return F.timestamp_diff("SECOND", F.expr("timestamp_ntz'1970-01-01 00:00:00'"), F.col(c) if isinstance(c, str) else c)


_WORD = (1 << 32) - 1
#: Fixed values of Murmur3, the hash behind Spark's hash partitioning.
_C1, _C2, _F1, _F2, _ADD = 0xCC9E2D51, 0x1B873593, 0x85EBCA6B, 0xC2B2AE35, 0xE6546B64


def _let(x: Column, f) -> Column:
    """f(x) with x worked out once, however often f names it."""
    return F.element_at(F.transform(F.array(x), f), 1)


def _times(by: int):
    """The lower 32 bits of a product, without overflow."""
    low = lambda x: x.bitwiseAND(F.lit(0xFFFF)) * F.lit(by)
    high = lambda x: F.shiftleft((F.shiftright(x, 16) * F.lit(by & 0xFFFF)).bitwiseAND(F.lit(0xFFFF)), 16)
    return lambda x: (low(x) + high(x)).bitwiseAND(F.lit(_WORD))


def _right(by: int):
    """Rotated right."""
    return lambda x: F.shiftright(x, by).bitwiseOR(F.shiftleft(x, 32 - by).bitwiseAND(F.lit(_WORD)))


def _mixed(*shifts: int):
    """x with itself shifted right by each."""
    def f(x: Column) -> Column:
        out = x
        for k in shifts:
            out = out.bitwiseXOR(F.shiftright(x, k))
        return out

    return f


def seat(part: Column, *key: Column) -> Column:
    """The int that, as a column after `key`, makes Spark's hash partitioning by (key, seat) choose the partition `part`.

    Murmur3 takes its input a word at a time and every step can be undone, so the last word follows from the wanted
    hash, `part` itself. A placement of any kind is thus a hash partitioning that aggregations and joins make use of.
    """
    inverse = lambda c: pow(c, -1, 1 << 32)
    hashed = F.hash(*key).cast("long").bitwiseAND(F.lit(_WORD))
    x = part.cast("long")
    for f in (
        _mixed(16), _times(inverse(_F2)), _mixed(13, 26), _times(inverse(_F1)), _mixed(16),
        lambda y: (y.bitwiseXOR(F.lit(4)) + F.lit((1 << 32) - _ADD)).bitwiseAND(F.lit(_WORD)), _times(inverse(5)), _right(13),
        lambda y: y.bitwiseXOR(hashed), _times(inverse(_C2)), _right(15), _times(inverse(_C1)),
        lambda y: F.when(y >= F.lit(1 << 31), y - F.lit(1 << 32)).otherwise(y),
    ):
        x = _let(x, f)
    return x.cast("int")
