"""Order helper: the next row by an integer key, without a global window.

Rows are windowed in blocks whose bounds are quantiles of the key, so blocks are even however sparse
or clustered keys are. A key that holds many quantiles has its rows spread over that many blocks by a
hash of what they carry. Each block's last row looks at the first row of the next block that has one;
after the last row comes the first. The number of blocks is bounded, so what is known of the blocks
as such (bounds, which are empty) is bounded too; rows are shuffled once, by their block.

Cases: null keys come first; rows that share a key are ordered by a hash of what they carry, then by
it; rows equal in all of that are neighbours, and share a block; a single row follows itself; an empty
table gives an empty result; other columns pass through.
"""

from __future__ import annotations

from math import isqrt

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: Rows aimed at per block, and the most blocks there are.
BLOCK_ROWS, MOST_BLOCKS = 4096, 8192
_EMPTY = "array<bigint>"


def _below(bounds: list[int], value: Column, equal: bool) -> Column:
    """How many of the sorted bounds are less than the value (or equal to it), by groups of bounds."""
    if not bounds:
        return F.lit(0)
    width = isqrt(len(bounds)) + 1
    groups = [bounds[i : i + width] for i in range(0, len(bounds), width)]

    def passed(listed: Column) -> Column:
        return F.size(F.filter(listed, lambda b: (b <= value) if equal else (b < value)))

    whole = passed(F.lit([g[-1] for g in groups]).cast(_EMPTY))
    rest = F.coalesce(F.get(F.lit(groups).cast(f"array<{_EMPTY}>"), whole), F.array().cast(_EMPTY))
    return whole * F.lit(width) + passed(rest)


def with_next(rows: DataFrame, order: str, carried: list[str], block_rows: int = BLOCK_ROWS, most_blocks: int = MOST_BLOCKS) -> DataFrame:
    """Adds __block, __pos (a unique place), next_block, next_pos and next_<c> for each carried column, of the following row."""
    key = F.coalesce(F.col(order).cast("long"), F.lit(-(1 << 62)))
    blocks = max(1, min(most_blocks, -(-rows.count() // block_rows)))
    bounds = []
    if blocks > 1:
        bounds = rows.agg(F.percentile_approx(key, [i / blocks for i in range(1, blocks)], F.lit(20 * blocks))).first()[0]
    tie = F.shiftrightunsigned(F.xxhash64(*carried), 1)
    low, high = _below(bounds, F.col("__key"), False), _below(bounds, F.col("__key"), True)
    # Rows at a bound that occurs j times are spread over the j + 1 blocks it touches, in the order of the tie.
    spread = F.floor(F.col("__tie").cast("double") / F.lit(float(1 << 63)) * (F.col("__high") - F.col("__low") + 1))
    placed = rows.withColumn("__key", key).withColumn("__tie", tie).withColumn("__low", low).withColumn("__high", high)
    placed = placed.withColumn("__block", (F.col("__low") + F.least(spread, F.col("__high") - F.col("__low"))).cast("int")).drop("__low", "__high")
    w = Window.partitionBy("__block").orderBy("__key", "__tie", *carried)
    following = F.struct(*[F.col(c).alias(f"c{i}") for i, c in enumerate(carried)])
    out = placed.withColumn("__pos", F.row_number().over(w)).withColumn("__next", F.lead(F.struct(F.lit(1).alias("there"), following.alias("row"))).over(w))
    firsts = out.where("__pos = 1").select(F.col("__block").alias("first_block"), following.alias("first"))
    # At most most_blocks + 1 rows: which block follows which.
    every = Window.partitionBy(F.lit(1))
    used = placed.select(F.col("__block").alias("b")).distinct()
    order_of = used.select(F.col("b").alias("__block"), F.coalesce(F.lead("b").over(every.orderBy("b")), F.min("b").over(every)).alias("first_block"))
    heads = order_of.join(firsts, "first_block")
    joined = out.join(heads, "__block", "left")  # both sides are dealt by __block already: no further shuffle of the rows
    inside = F.col("__next").isNotNull()
    carried_on = [F.when(inside, F.col(f"__next.row.c{i}")).otherwise(F.col(f"first.c{i}")).alias(f"next_{c}") for i, c in enumerate(carried)]
    return joined.select(*rows.columns, "__block", "__pos", F.when(inside, F.col("__block")).otherwise(F.col("first_block")).alias("next_block"), F.when(inside, F.col("__pos") + 1).otherwise(F.lit(1)).alias("next_pos"), *carried_on)
