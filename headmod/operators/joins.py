"""Joins that Spark has no operator for: range, as-of, interval and swapped-key joins, without nested loops over large sides."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import window as W

from headmod.sources.folders import shared_dir


def range_join(points: DataFrame, ranges: DataFrame, value: str, low: str, high: str, width: float) -> DataFrame:
    """Rows of points whose value is in [low, high) of a range.

    Values and ranges meet by equality of cells of a fixed width; a range is repeated for each cell it touches, so the
    width should be near the typical length of a range.
    """
    cells = ranges.where(F.col(low) < F.col(high)).withColumn("_cell", F.explode(F.sequence(F.floor(F.col(low) / width), F.floor(F.col(high) / width))))
    own = points.withColumn("_cell", F.floor(F.col(value) / width))
    return own.join(cells, "_cell").where((F.col(value) >= F.col(low)) & (F.col(value) < F.col(high))).drop("_cell")


def asof_join(left: DataFrame, right: DataFrame, key: str, time: str, right_time: str, columns: list[str]) -> DataFrame:
    """Each left row with the columns of the latest right row of its key at or before its time (nulls if none).

    One union, one shuffle by key and one window, instead of a join of all pairs of a key.
    """
    from pyspark.sql import window as W

    payload = F.struct(*(F.col(c) for c in columns))
    names = [c for c in left.columns if c not in (key, time)]
    a = left.select(F.col(key).alias("_k"), F.col(time).alias("_t"), F.lit(1).alias("_side"), F.struct(*names).alias("_l"), F.lit(None).cast(right.select(payload.alias("p")).schema["p"].dataType).alias("_r"))
    b = right.select(F.col(key).alias("_k"), F.col(right_time).alias("_t"), F.lit(0).alias("_side"), F.lit(None).cast(a.schema["_l"].dataType).alias("_l"), payload.alias("_r"))
    order = W.Window.partitionBy("_k").orderBy("_t", "_side").rowsBetween(W.Window.unboundedPreceding, 0)
    rows = a.unionByName(b).withColumn("_last", F.last("_r", ignorenulls=True).over(order)).where("_side = 1")
    return rows.select(F.col("_k").alias(key), F.col("_t").alias(time), "_l.*", *(F.col(f"_last.{c}").alias(c) for c in columns))


def interval_join(left: DataFrame, right: DataFrame, key: str, time: str, right_time: str, seconds: int) -> DataFrame:
    """Pairs of one key where the right time is within [time, time + seconds].

    Time is cut to cells of that length: a left row looks in its own cell and the next, both by equality.
    """
    cell = lambda c: F.floor(F.unix_timestamp(F.col(c).cast("timestamp")) / seconds)
    a = left.withColumn("_cell", F.explode(F.array(cell(time), cell(time) + 1)))
    b = right.withColumn("_cell", cell(right_time))
    return a.join(b, [key, "_cell"]).where(F.col(right_time).between(F.col(time), F.col(time) + F.make_interval(secs=F.lit(seconds)))).drop("_cell")


def swapped(pairs: DataFrame, a: str, b: str) -> DataFrame:
    """Pairs whose swapped pair also occurs, by one aggregation over the unordered key."""
    key = [F.least(a, b).alias("_x"), F.greatest(a, b).alias("_y")]
    both = pairs.select(*key, (F.col(a) <= F.col(b)).alias("_d")).groupBy("_x", "_y").agg(F.bool_or("_d").alias("_p"), F.bool_or(~F.col("_d")).alias("_q"))
    return both.where("_p and _q and _x <> _y").select(F.expr(f"inline(array(struct(_x as {a}, _y as {b}), struct(_y as {a}, _x as {b})))"))


def salted_join(large: DataFrame, small: DataFrame, key: str, salts: int = 16) -> DataFrame:
    """An equality join whose hot keys on the large side are spread over ``salts`` tasks; the small side is repeated."""
    a = large.withColumn("_salt", F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int"))
    b = small.withColumn("_salt", F.explode(F.sequence(F.lit(0), F.lit(salts - 1))))
    return a.join(b, [key, "_salt"]).drop("_salt")


def block_pairs(rows: DataFrame, queries: DataFrame, block: int = 1024, tasks: int = 8192) -> DataFrame:
    """Blocks of about ``block`` rows with blocks of queries, all with all: arrays ``_p`` and ``_q`` of structs, a row for each two.

    Such a cell is an equality of two numbers. Its work is its pairs, of which bytes say little, so the partitions follow the
    number of cells (``tasks`` at most), which adaptive execution leaves alone. Rows are dealt to blocks by their places, so
    that copies do not gather; both inputs must give a task that runs again the same rows in the same order, as files do.
    """
    ni, nj = (max(1, -(-df.count() // block)) for df in (rows, queries))

    def packed(df: DataFrame, name: str, own: str, n: int, other: str, times: int) -> DataFrame:
        row = F.struct(*df.columns).alias("_row")
        dealt = df.select(row, F.monotonically_increasing_id().alias("_at")).groupBy(F.pmod(F.xxhash64("_at"), F.lit(n)).cast("int").alias(own)).agg(F.collect_list("_row").alias(name))
        return dealt.withColumn(other, F.explode(F.sequence(F.lit(0), F.lit(times - 1)))).repartition(min(ni * nj, tasks), "_i", "_j")

    return packed(rows, "_p", "_i", ni, "_j", nj).join(packed(queries, "_q", "_j", nj, "_i", ni), ["_i", "_j"]).select("_p", "_q")


def against_blocks(rows: DataFrame, queries: DataFrame, block: int = 256) -> DataFrame:
    """Every row with every one of a stated set of queries, by cells of blocks."""
    met = block_pairs(rows, queries, block).select(F.explode("_p").alias("_p"), "_q")
    return met.select("_p.*", F.explode("_q").alias("_q")).select(*rows.columns, "_q.*")


def numbered(df: DataFrame, by: list[str], name: str, start: int = 1) -> DataFrame:
    """Rows numbered in an order without one global window: a range sort, counts of its partitions, and offsets of those."""
    part, row = "_part", "_row"
    shared_dir(df.sparkSession)
    ranged = df.sort(*by).withColumn(part, F.spark_partition_id()).withColumn(row, F.monotonically_increasing_id().bitwiseAND(F.lit((1 << 33) - 1))).checkpoint()
    counts = ranged.groupBy(part).agg(F.count("*").alias("_n"))  # a row for each partition
    before = counts.select(part, (F.sum("_n").over(W.Window.orderBy(part).rowsBetween(W.Window.unboundedPreceding, 0)) - F.col("_n")).alias("_before"))
    return ranged.join(F.broadcast(before), part).select(*df.columns, (F.col("_before") + F.col(row) + start).alias(name))
