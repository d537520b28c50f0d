"""Tree numbers: a root number of ``ROOT`` characters, then ``WIDTH`` characters for each level (a dot and three digits, or a letter and two signs past 999;
in levels that may be wider, any character from A on takes the place of the letter).

The number of a parent is the number without its last level, so ancestors, depths and shortest paths are string
prefixes: no graph walk is needed on a tree.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column
from pyspark.sql import functions as F

ROOT = 3
WIDTH = 4
#: levels below the root that the closed forms unroll; deeper trees give their own height
HEIGHT = 4


def _c(x: Column | str) -> Column:
    return F.col(x) if isinstance(x, str) else x


def depth(number: Column | str) -> Column:
    """Levels below the root number."""
    return ((F.length(_c(number)) - ROOT) / WIDTH).cast("int")


def parent_number(number: Column | str) -> Column:
    """Number of the parent; null for a root."""
    n = _c(number)
    return F.when(F.length(n) > ROOT, F.substring(n, F.lit(1), F.length(n) - WIDTH))


def path_numbers(number: Column | str) -> Column:
    """All prefixes from the root to the number itself."""
    n = _c(number)
    return F.transform(F.sequence(F.lit(0), depth(n)), lambda k: F.substring(n, F.lit(1), ROOT + WIDTH * k))


#: Numbers that are written in digits, and the largest one that a level holds with letters from A to Z.
DIGITS = 10 ** (WIDTH - 1)
MOST = DIGITS + 26 * 36 * 36 - 1
#: The largest one if every character from A up to the surrogates counts as a letter: 71,580,375.
WIDEST = DIGITS + (0xD800 - 65) * 36 * 36 - 1


def level_code(value: Column | str, most: int = MOST) -> Column:
    """A level from an integer up to ``most``: a dot and three digits, or above 999 a letter and two of 36 signs, in order.

    Past ``MOST`` the characters that follow Z stand for the letter, up to ``WIDEST``. Null stays null; a negative or larger number
    raises an error when it is met, so no two numbers share a code.
    """
    if not DIGITS <= most <= WIDEST:
        raise ValueError(f"the largest number of a level is from {DIGITS} to {WIDEST}")
    n = _c(value).cast("long")
    more = n - DIGITS
    sign = F.lpad(F.conv((more % 1296).cast("string"), 10, 36), 2, "0")
    point = F.lit(65) + F.floor(more / 1296)
    # char() counts modulo 256
    letter = F.char(point) if most <= MOST else F.decode(F.unhex(F.lpad(F.hex(point), 4, "0")), "UTF-16BE")
    wide = F.concat(letter, sign)
    wrong = F.raise_error(F.concat(F.lit("a level holds numbers from 0 to "), F.lit(str(most)), F.lit(", not "), n.cast("string")))
    code = F.when(n.between(0, DIGITS - 1), F.lpad(n.cast("string"), WIDTH - 1, "0")).when(n.between(DIGITS, most), wide).when(n.isNull(), F.lit(None)).otherwise(wrong)
    return F.concat(F.lit("."), code)


def common_levels(a: Column | str, b: Column | str, height: int = HEIGHT) -> Column:
    """Nodes on the common part of two paths, the root included; 0 for two roots. A sum of CASEs, so it stays in codegen."""
    x, y = _c(a), _c(b)

    def same(k: int) -> Column:
        n = ROOT + WIDTH * k
        return F.when((F.length(x) >= n) & (F.length(y) >= n) & (F.substring(x, 1, n) == F.substring(y, 1, n)), 1).otherwise(0)

    return reduce(lambda s, k: s + same(k), range(1, height + 1), same(0))


def tree_path_len(a: Column | str, b: Column | str, height: int = HEIGHT) -> Column:
    """Edges on the shortest path; trees with different root numbers hang under one virtual root."""
    return (depth(a) + depth(b) + 2 - 2 * common_levels(a, b, height)).cast("int")
