"""Operators that Spark lacks, composed of DataFrame operations."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F


def sessionize(df: DataFrame, by: str, ts: str, tie: str, gap_seconds: int) -> DataFrame:
    """df with session: a running number for each `by`; a new one starts after a pause longer than the gap.

    A pause of exactly the gap stays inside. One shuffle by `by`.
    """
    order = Window.partitionBy(by).orderBy(ts, tie)
    micros = F.unix_micros(F.col(ts).cast("timestamp"))
    fresh = F.coalesce((micros - F.lag(micros).over(order) > gap_seconds * 1_000_000).cast("int"), F.lit(1))
    return df.withColumn("_fresh", fresh).withColumn("session", F.sum("_fresh").over(order.rowsBetween(Window.unboundedPreceding, 0))).drop("_fresh")


def asof_join(left: DataFrame, right: DataFrame, by: Sequence[str], left_ts: str, right_ts: str, values: Sequence[str], strict: bool = False, direction: str = "backward") -> DataFrame:
    """Every left row with the values of the last right row at or before it; null where none is.

    direction: `forward` takes the first right row at or after it, `nearest` the closer of both, the earlier one at equal
    distance. Null keys form a group of their own, unlike in a join. strict leaves out equal times. A union and windows over both sides: one shuffle, no pair is formed.
    """
    tag = F.lit(1 if strict else 0)
    row = F.struct(F.col(right_ts).alias("_at"), *values)
    blank = F.lit(None).cast(right.select(row.alias("r")).schema["r"].dataType)
    keep = [c for c in left.columns if c not in (*by, left_ts)]
    both = left.select(*by, F.col(left_ts).alias("_ts"), (1 - tag).alias("_side"), F.lit(True).alias("_left"), F.struct(*keep).alias("_kept") if keep else F.lit(None).alias("_kept"), blank.alias("_row"))
    kept_type = both.schema["_kept"].dataType
    both = both.unionByName(right.select(*by, F.col(right_ts).alias("_ts"), tag.alias("_side"), F.lit(False).alias("_left"), F.lit(None).cast(kept_type).alias("_kept"), row.alias("_row")))
    latest = lambda order: F.last("_row", ignorenulls=True).over(Window.partitionBy(*by).orderBy(order, "_side").rowsBetween(Window.unboundedPreceding, 0))
    before, after = latest(F.asc("_ts")), latest(F.desc("_ts"))
    if direction == "nearest":
        micros = "timestamp" in both.schema["_ts"].dataType.typeName()
        num = (lambda c: F.unix_micros(c.cast("timestamp"))) if micros else (lambda c: c)
        both = both.withColumn("_before", before).withColumn("_after", after)
        closer = F.col("_before").isNull() | (num(F.col("_after._at")) - num(F.col("_ts")) < num(F.col("_ts")) - num(F.col("_before._at")))
        both = both.withColumn("_row", F.when(F.col("_after").isNotNull() & closer, F.col("_after")).otherwise(F.col("_before")))
    else:
        both = both.withColumn("_row", {"backward": before, "forward": after}[direction])
    found = both.where("_left")
    return found.select(*by, F.col("_ts").alias(left_ts), *(F.col(f"_kept.{c}").alias(c) for c in keep), *(F.col(f"_row.{v}").alias(v) for v in values))


def _before(cells: DataFrame, width: int, levels: int) -> DataFrame:
    """(cell, before): the greatest top of all cells below, from (cell, top).

    Within ranges of `width` cells first, then between ranges. After all levels one task orders a row for each
    width ** (levels + 1) keys.
    """
    below = lambda *by: F.max("top").over(Window.partitionBy(*by).orderBy("cell").rowsBetween(Window.unboundedPreceding, -1))
    if not levels:
        return cells.select("cell", below().alias("before"))
    outer = cells.withColumn("outer", F.floor(F.col("cell") / width))
    carried = _before(outer.groupBy(F.col("outer").alias("cell")).agg(F.max("top").alias("top")), width, levels - 1).toDF("outer", "carried")
    return outer.withColumn("own", below("outer")).join(carried, "outer").select("cell", F.coalesce("own", "carried").alias("before"))


def predecessor(missing: DataFrame, keys: DataFrame, key: str, width: int) -> DataFrame:
    """missing (key) with gap: the greatest existing key below it, null where there is none. Keys are integers.

    A window over all keys would be one task. Keys fall into ranges of `width` instead; a range's own predecessor is
    found within it, and the ends of ranges, one row each, are carried over between ranges. Null keys are left out.
    """
    missing, keys = (df.where(F.col(key).isNotNull()) for df in (missing, keys))
    cell = F.floor(F.col(key) / width)
    ends = keys.groupBy(cell.alias("cell")).agg(F.max(key).alias("top"))
    cells = ends.unionByName(missing.select(cell.alias("cell")).distinct().withColumn("top", F.lit(None).cast("long"))).groupBy("cell").agg(F.max("top").alias("top"))
    before = _before(cells, width, 1)
    both = missing.select(key, cell.alias("cell"), F.lit(True).alias("asks")).unionByName(keys.select(key, cell.alias("cell"), F.lit(False).alias("asks")))
    own = F.max(F.when(~F.col("asks"), F.col(key))).over(Window.partitionBy("cell").orderBy(key).rowsBetween(Window.unboundedPreceding, -1))
    return both.withColumn("own", own).where("asks").join(before, "cell").select(key, F.coalesce("own", "before").alias("gap"))


def merge_intervals(df: DataFrame, by: Sequence[str], lo: str, hi: str) -> DataFrame:
    """Union of overlapping or touching intervals of each `by`: (by, lo, hi).

    Islands are counted by range, not by row: repeated intervals must fall into one, whichever of them comes first.
    """
    w = Window.partitionBy(*by).orderBy(lo, hi)
    reach = F.max(hi).over(w.rowsBetween(Window.unboundedPreceding, -1))
    island = F.sum(F.coalesce((F.col(lo) > F.col("_reach")).cast("int"), F.lit(1))).over(w.rangeBetween(Window.unboundedPreceding, Window.currentRow))
    return df.withColumn("_reach", reach).withColumn("_island", island).groupBy(*by, "_island").agg(F.min(lo).alias(lo), F.max(hi).alias(hi)).drop("_island")


def range_join(points: DataFrame, intervals: DataFrame, by: Sequence[str], point: str, lo: str, hi: str, width: int) -> DataFrame:
    """Points inside closed intervals of the same `by`: an equi-join on cells of `width`, with the exact test on top.

    A null point, a null end and an interval whose end is below its start match nothing.
    """
    cells = intervals.withColumn("_cell", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))
    return points.withColumn("_cell", F.floor(F.col(point) / width)).join(cells, [*by, "_cell"]).where(F.col(point).between(F.col(lo), F.col(hi))).drop("_cell")


def overlap_join(left: DataFrame, right: DataFrame, by: Sequence[str], lo: str, hi: str, other_lo: str, other_hi: str, width: int) -> DataFrame:
    """Pairs of closed intervals of the same `by` that have a point in common, once each.

    Both sides are spread over cells of `width`; a pair counts in the cell of its later start. Null ends match nothing.
    """
    cell = lambda c: F.floor(F.col(c) / width)
    spread = lambda df, a, b: df.where(F.col(a) <= F.col(b)).withColumn("_cell", F.explode(F.sequence(cell(a), cell(b))))
    both = spread(left, lo, hi).join(spread(right, other_lo, other_hi), [*by, "_cell"])
    return both.where((F.col(lo) <= F.col(other_hi)) & (F.col(other_lo) <= F.col(hi)) & (F.col("_cell") == F.greatest(cell(lo), cell(other_lo)))).drop("_cell")


def hash_sample(df: DataFrame, key: str, digits: str) -> DataFrame:
    """Rows whose key's MD5 begins with one of these hex digits: a sixteenth each, the same rows in every table and run."""
    return df.where(F.substring(F.md5(F.col(key).cast("string").cast("binary")), 1, 1).isin(*digits))


def top_k(df: DataFrame, by: Sequence[str], order: Sequence[Column], k: int) -> DataFrame:
    """The first k rows of each group in a total order."""
    return df.withColumn("rank", F.row_number().over(Window.partitionBy(*by).orderBy(*order))).where(F.col("rank") <= k)
