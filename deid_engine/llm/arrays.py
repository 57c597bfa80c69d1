"""Array expressions shared by the operators that stay within DataFrame functions."""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F


def let(value: Column, use) -> Column:
    """use(value) with value computed once per row; inside a lambda an expression would run per element."""
    return F.element_at(F.transform(F.array(value), use), 1)


def prefix_sums(values: Column, block: int = 512) -> Column:
    """Sums before each element."""
    return _before(values, lambda a, x: a + x, block)


def prefix_maxima(values: Column, block: int = 512) -> Column:
    """Greatest value before each element, 0 at least."""
    return _before(values, F.greatest, block)


def _before(values: Column, op, block: int) -> Column:
    """op over the elements before each one, from 0. Blocks keep the array copies of the running fold linear in the length."""

    def running(part: Column, start: Column) -> Column:
        return F.aggregate(part, F.array(start), lambda acc, x: F.concat(acc, F.array(op(F.element_at(acc, -1), x))))

    def of(v: Column) -> Column:
        n = F.size(v)
        blocks = F.sequence(F.lit(0), F.greatest(F.floor((n - 1) / block).cast("int"), F.lit(0)))
        cut = lambda b: F.slice(v, b * block + 1, block)
        whole = F.transform(blocks, lambda b: F.aggregate(cut(b), F.lit(0).cast("long"), lambda a, x: op(a, x)))
        return let(running(whole, F.lit(0).cast("long")), lambda before: F.flatten(F.transform(blocks, lambda b: let(running(cut(b), F.element_at(before, b + 1)), lambda r: F.slice(r, 1, F.size(r) - 1)))))

    return let(values, of)
