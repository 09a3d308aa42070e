"""Positions, blocks and chunks."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window, functions as F

from ..storage import materialize


def with_position(
    df: DataFrame, order_by: Sequence[str], seq_by: Sequence[str] = (), method: str = "two_pass", keep: Sequence[str] | None = None, few_sequences: bool = False
) -> DataFrame:
    """Adds pos, counted from 0 in the order of ``order_by`` within ``seq_by``.

    "two_pass" sorts by range partitions, writes them, counts the rows of each partition and adds the counts before it (one row
    per partition, broadcast); rows equal in all keys are spread over partitions by their number in the input. "window" numbers
    in one window, for sequences that fit one task. Rows of a null sequence are one sequence; an empty table gives no rows.

    keep: the columns of the result besides pos, so that keys of the order needn't be written; all by default. few_sequences: the
    starts of all sequences fit a broadcast, so the rows of "two_pass" are not dealt out again and stay in order.
    """
    if method == "window":
        df = df if keep is None else df.select(*keep, *[c for c in dict.fromkeys([*seq_by, *order_by]) if c not in keep])
        w = Window.partitionBy(*seq_by).orderBy(*order_by)
        placed = df.withColumn("pos", (F.row_number().over(w) - 1).cast("long"))
        return placed if keep is None else placed.select(*keep, "pos")
    if method != "two_pass":
        raise ValueError("method must be two_pass or window")
    keys = [*seq_by, *order_by]
    numbered = df.withColumn("_tie", F.monotonically_increasing_id())
    ranged = numbered.repartitionByRange(*keys, "_tie").sortWithinPartitions(*keys, "_tie").drop("_tie")
    kept = df.columns if keep is None else keep
    stamped = ranged.withColumn("_at", F.monotonically_increasing_id())
    stamped = materialize(stamped.select(*dict.fromkeys([*kept, *seq_by]), "_at"))
    part, row = F.shiftright("_at", 33), F.col("_at").bitwiseAND(F.lit((1 << 33) - 1))
    stamped = stamped.withColumn("_part", part)
    if seq_by:
        return _within(stamped, row, list(seq_by), few_sequences).select(*kept, "pos")
    counts = stamped.groupBy("_part").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("_part", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))  # one row per partition
    placed = stamped.join(F.broadcast(offsets), "_part").withColumn("pos", F.col("_before") + row)
    return placed.drop("_part", "_before", "_at")


def _within(stamped: DataFrame, row: Column, seq_by: list[str], few: bool) -> DataFrame:
    """Positions by sequence, joined by partition and sequence, so a sequence of many partitions meets no single task."""
    runs = stamped.groupBy("_part", *seq_by).agg(F.count(F.lit(1)).alias("_n"), F.min(row).alias("_first"))
    before = Window.partitionBy(*seq_by).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1)
    shift = F.coalesce(F.sum("_n").over(before), F.lit(0)) - F.col("_first")
    runs = runs.select(F.col("_part").alias("_run"), *[F.col(c).alias(f"_run_{c}") for c in seq_by], shift.alias("_shift"))
    same = F.col("_part") == F.col("_run")
    for c in seq_by:
        same = same & F.col(c).eqNullSafe(F.col(f"_run_{c}"))
    placed = stamped.join(F.broadcast(runs) if few else runs, same).withColumn("pos", F.col("_shift") + row)
    return placed.drop("_part", "_at", "_run", "_shift", *[f"_run_{c}" for c in seq_by])


_LEAST_PART, _MOST_PART, _MOST_STEPS = 1 << 14, 1 << 18, 1 << 14


def _numbers_sql(values: Sequence[int], kind: str) -> str:
    """An array of constants, however long, as one constant text."""
    return f"CAST(split('{','.join(map(str, values))}', ',') AS array<{kind}>)"


def with_position_in_parts(df: DataFrame, order_by: Sequence[str], seq: str, keep: Sequence[str], part_rows: int | None = None) -> DataFrame:
    """The columns of ``keep``, pos as with_position() counts it, and part: a part's rows are of one sequence and lie in one partition, in order.

    Nothing is written: two passes count the rows in steps of equal width of the first key, neighbouring steps make parts of about
    ``part_rows`` rows, which are dealt out by their number, and a part starts where the counts before it end. ``seq`` is a column
    of numbers from 0 on, few of them; the first key is a long. Where one step holds far more rows than its share (equal or very
    uneven keys), rows are placed by with_position() and all belong to part 0.
    """
    key = order_by[0]
    found = sorted(df.groupBy(seq).agg(F.count(F.lit(1)), F.min(key), F.max(key)).collect())
    if part_rows is None:
        part_rows = min(max(sum(r[1] for r in found) // (4 * df.sparkSession.sparkContext.defaultParallelism), _LEAST_PART), _MOST_PART)
    least, width, share, base = ([0] * (found[-1][0] + 1 if found else 0) for _ in range(4))
    flat = 0
    for number, n, low, high in found:
        low, high = low or 0, high or 0  # both null or none
        steps = min(max(4 * n // part_rows, 1), _MOST_STEPS)
        least[number], width[number], share[number], base[number] = low, (high - low) // steps + 1, n // steps, flat
        flat += steps + 1  # step 0 has the null keys, which come first
    part_of, starts = [0] * flat, []
    even = bool(found) and all(r[2] is None or r[3] - r[2] < 2**63 for r in found)
    if even:
        of = lambda values: f"get({_numbers_sql(values, 'bigint')}, CAST({seq} AS int))"
        step = f"CASE WHEN {key} IS NULL THEN 0 ELSE 1 + ({key} - {of(least)}) div {of(width)} END"
        place = F.expr(f"CAST({of(base)} + {step} AS int)")
        last, size, pos = None, 0, 0
        for at, number, n in sorted(df.groupBy(place.alias("_place"), seq).agg(F.count(F.lit(1))).collect()):
            even = even and n <= 4 * max(part_rows, share[number])
            if number != last or size + n > part_rows:
                last, size, pos = number, 0, pos if number == last else 0
                starts.append(pos)
            part_of[at] = len(starts) - 1
            size, pos = size + n, pos + n
    if not even:
        return with_position(df, order_by, [seq], keep=keep, few_sequences=True).withColumn("part", F.lit(0))
    dealt = df.withColumn("part", F.get(F.expr(_numbers_sql(part_of, "int")), place)).repartitionById(len(starts), "part")
    # Equal keys are ordered by what is kept, so that a task that runs again finds the same places.
    ordered = dealt.sortWithinPartitions(*dict.fromkeys([*order_by, *(c for c in keep if c != seq)])).withColumn("_row", F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1)))
    return ordered.select(*keep, (F.get(F.expr(_numbers_sql(starts, "bigint")), F.col("part")) + F.col("_row")).alias("pos"), "part")


def with_ranks(df: DataFrame, column: str) -> DataFrame:
    """Adds rank, the place of the value among the column's distinct values by falling frequency, ties by value; nulls have a null rank."""
    counts = df.where(F.col(column).isNotNull()).groupBy(column).agg(F.count(F.lit(1)).alias("_n"))
    ranks = with_position(counts.withColumn("_fall", -F.col("_n")), ["_fall", column]).select(F.col(column).alias("_key"), F.col("pos").alias("rank"))
    return df.join(ranks, df[column] == F.col("_key"), "left").drop("_key")


def with_blocks(df: DataFrame, k: int) -> DataFrame:
    """Adds block_id and lane; they depend on pos only, so later shuffles don't matter."""
    return df.withColumns({"block_id": F.expr(f"pos div {int(k)}"), "lane": F.pmod("pos", F.lit(k)).cast("int")})


def with_chunks(df: DataFrame, chunk_values: int) -> DataFrame:
    return df.withColumn("chunk_id", F.expr(f"pos div {int(chunk_values)}"))


def compact_nulls(df: DataFrame, chunk_values: int) -> DataFrame:
    """(seq_id, pos, value) without nulls, the values of each chunk moved up to its start, as chunks store them.

    Blocks of a chunk keep to it if chunk_values is a multiple of their size. A window holds one chunk.
    """
    w = Window.partitionBy("seq_id", "_chunk").orderBy("pos")
    rows = df.where(F.col("value").isNotNull()).withColumn("_chunk", F.expr(f"pos div {int(chunk_values)}"))
    moved = F.col("_chunk") * F.lit(chunk_values) + F.row_number().over(w) - 1
    return rows.select("seq_id", moved.cast("long").alias("pos"), "value")


def block_arrays(df: DataFrame, k: int) -> DataFrame:
    """(seq_id, block_id, n, values): each block's values by lane, filled up with zeros. A block holds k values at most."""
    rows = with_blocks(df, k).groupBy("seq_id", "block_id").agg(F.array_sort(F.collect_list(F.struct("lane", "value"))).alias("b"))
    values = F.transform("b", lambda x: x["value"])
    filled = F.concat(values, F.array_repeat(F.lit(0).cast("long"), F.lit(k) - F.size("b")))
    return rows.select("seq_id", "block_id", F.size("b").alias("n"), filled.alias("values"))
