"""Array expressions whose cost stays linear."""

from __future__ import annotations

from pyspark.sql import Column, functions as F

_BLOCK = 64


def let(value: Column, body) -> Column:
    """Evaluate ``value`` once and pass it to ``body``."""
    return F.element_at(F.transform(F.array(value), body), 1)


def offsets(lengths: Column) -> Column:
    """Exclusive prefix sums of an integer array, by sums of blocks and of blocks of blocks, so that long arrays stay cheap."""
    total = lambda a, x: a + x
    zero = F.lit(0)
    block = lambda i: F.shiftright(i, 6)  # noqa: E731  blocks of _BLOCK

    def sums(values: Column) -> Column:
        return F.transform(F.sequence(zero, block(F.size(values) - 1)), lambda b: F.aggregate(F.slice(values, b * _BLOCK + 1, _BLOCK), zero, total))

    def before(values: Column, starts: Column) -> Column:
        """Prefix sums from those of the values' blocks."""
        inside = lambda i: F.aggregate(F.slice(values, block(i) * _BLOCK + 1, i - block(i) * _BLOCK), zero, total)
        return F.transform(values, lambda _, i: F.get(starts, block(i)) + inside(i))

    def over(values: Column) -> Column:
        def with_sums(low: Column) -> Column:
            def with_high(high: Column) -> Column:
                tops = F.transform(high, lambda _, i: F.aggregate(F.slice(high, 1, i), zero, total))
                return let(tops, lambda t: let(before(low, t), lambda starts: before(values, starts)))

            return let(sums(low), with_high)

        return F.when(F.size(values) > 0, let(sums(values), with_sums)).otherwise(F.transform(values, lambda x: zero))

    return let(lengths, over)


# ---------------------------------------------------------------- as SQL text, which is one call to the JVM however long it is


def let_sql(name: str, value: str, body: str) -> str:
    """``body`` with ``value``, evaluated once, as ``name``."""
    return f"element_at(transform(array({value}), {name} -> {body}), 1)"


def upto_sql(n: str) -> str:
    """0, 1, .. n - 1."""
    return f"CASE WHEN {n} > 0 THEN sequence(0, CAST({n} AS int) - 1) ELSE CAST(array() AS array<int>) END"


def offsets_sql(lengths: str) -> str:
    """offsets() of the array named ``lengths``, by blocks of 8, which suit arrays of up to some ten thousands."""
    total = lambda values: f"aggregate({values}, 0, (a, x) -> a + x)"
    sums = lambda values: f"transform(sequence(0, shiftright(size({values}) - 1, 3)), b -> {total(f'slice({values}, b * 8 + 1, 8)')})"
    before = lambda values, starts: f"transform({values}, (y, i) -> get({starts}, shiftright(i, 3)) + {total(f'slice({values}, i - (i & 7) + 1, i & 7)')})"
    tops = f"transform(_high, (y, i) -> {total('slice(_high, 1, i)')})"
    placed = let_sql("_starts", let_sql("_tops", tops, before("_low", "_tops")), before(lengths, "_starts"))
    return f"CASE WHEN size({lengths}) > 0 THEN {let_sql('_low', sums(lengths), let_sql('_high', sums('_low'), placed))} ELSE CAST(array() AS array<int>) END"
