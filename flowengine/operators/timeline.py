"""Order-dependent columns of a key whose rows are cut at time borders, so that a busy key is spread over many tasks.

A window over (key, bucket of time) sees the rows; what the buckets before have to say is one row for each of them, and
only those rows meet in a window over the key. Keys travel as one struct, in which null equals null.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql.window import WindowSpec

HOUR_MS = 3_600_000
PART = ["_key", "_bucket"]


def dealt(rows: DataFrame, keys: tuple[str, ...], time: str, tie: str, bucket_ms: int) -> DataFrame:
    """`rows` with _key, _bucket, and _at, by which the rows of a key are ordered. A row without a time is in the bucket of time zero."""
    bucket = F.coalesce(F.floor(F.col(time) / bucket_ms).cast("long"), F.lit(0).cast("long"))
    return rows.withColumns({"_key": F.struct(*keys), "_bucket": bucket, "_at": F.struct(time, tie)})


def inside() -> WindowSpec:
    return Window.partitionBy(*PART).orderBy("_at")


def across() -> WindowSpec:
    """Over one row for each bucket of a key: its buckets in order."""
    return Window.partitionBy("_key").orderBy("_bucket")


def with_previous(rows: DataFrame, keys: tuple[str, ...], time: str, tie: str, bucket_ms: int = HOUR_MS) -> DataFrame:
    """`rows` with _prev, the (time, tie) of the row before of the same key, null for its first row."""
    rows = dealt(rows, keys, time, tie, bucket_ms)
    ends = rows.groupBy(*PART).agg(F.max("_at").alias("_end")).select(*PART, F.lag("_end").over(across()).alias("_before"))
    marked = rows.withColumn("_prev", F.lag("_at").over(inside())).join(ends, PART, "left")
    return marked.withColumn("_prev", F.coalesce("_prev", "_before")).drop("_before", "_at", *PART)


def trailing_sum(rows: DataFrame, keys: tuple[str, ...], time: str, value: str, span_ms: int, name: str, bucket_ms: int = HOUR_MS) -> DataFrame:
    """`rows` with the sum of a whole-number `value` over the rows of the same key from `span_ms` before a row up to its time, ties
    included: null where none has a value. Rows without a time see each other only.

    A row enters at its time and leaves one past the span, so a running sum over both replaces the frame, whatever its width."""
    both = rows.withColumns({"_row": F.lit(True), "_in": F.col(value), "_n": F.col(value).isNotNull().cast("long"), "_when": F.col(time)})
    gone = rows.where(F.col(time).isNotNull() & F.col(value).isNotNull())
    gone = gone.select(*keys, F.lit(False).alias("_row"), (-F.col(value)).alias("_in"), F.lit(-1).cast("long").alias("_n"), (F.col(time) + span_ms + 1).alias("_when"))
    both = both.unionByName(gone, allowMissingColumns=True)
    both = both.withColumns({"_key": F.struct(*keys), "_bucket": F.struct(F.floor(F.col("_when") / bucket_ms).cast("long").alias("at"))})
    ends = both.where(F.col("_when").isNotNull()).groupBy(*PART).agg(F.sum("_in").alias("_in"), F.sum("_n").alias("_n"))
    earlier = across().rowsBetween(Window.unboundedPreceding, -1)
    ends = ends.select(*PART, F.sum("_in").over(earlier).alias("_in_before"), F.sum("_n").over(earlier).alias("_n_before"))
    running = Window.partitionBy(*PART).orderBy("_when")
    both = both.withColumns({"_in": F.sum("_in").over(running), "_n": F.sum("_n").over(running)}).where("_row").join(ends, PART, "left")
    none = F.lit(0).cast("long")
    found = F.coalesce("_in", none) + F.coalesce("_in_before", none)
    both = both.withColumn(name, F.when(F.col("_n") + F.coalesce("_n_before", none) > 0, found))
    return both.select(*rows.columns, name)


def first_of_last(rows: DataFrame, keys: tuple[str, ...], time: str, tie: str, n: int, name: str, bucket_ms: int = HOUR_MS) -> DataFrame:
    """`rows` with the `tie` of the first among the last `n` (2 or more) rows of the same key, the row itself included.

    A bucket hands on its last n - 1 rows; as each has one at least, the n - 1 buckets before hold all that a row can see."""
    rows, columns = dealt(rows, keys, time, tie, bucket_ms), rows.columns
    absent = F.col(time).isNull()  # such rows come last, in a bucket of their own, as in SQL where nulls are last
    rows = rows.withColumns({"_bucket": F.struct(absent.alias("none"), F.col("_bucket").alias("at")), "_at": F.struct(absent.alias("none"), time, F.col(tie).isNull().alias("open"), tie)})
    last = rows.withColumn("_back", F.row_number().over(Window.partitionBy(*PART).orderBy(F.desc("_at")))).where(F.col("_back") < n)
    tails = last.groupBy(*PART).agg(F.sort_array(F.collect_list("_at")).alias("_tail"))
    seen = F.flatten(F.collect_list("_tail").over(across().rowsBetween(1 - n, -1)))
    tails = tails.select(*PART, seen.alias("_seen")).select(*PART, F.slice("_seen", F.greatest(F.size("_seen") - (n - 2), F.lit(1)), n - 1).alias("_seen"))
    rows = rows.withColumns({"_no": F.row_number().over(inside()), "_far": F.lag(tie, n - 1).over(inside()), "_head": F.first(tie).over(inside())})
    rows, size = rows.join(tails, PART, "left"), F.size("_seen")
    carried = F.get("_seen", F.greatest(size - n + F.col("_no"), F.lit(0)))[tie]
    found = F.when(F.col("_no") >= n, F.col("_far")).when(size > 0, carried).otherwise(F.col("_head"))
    return rows.select(*columns, found.alias(name))
