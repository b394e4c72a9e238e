"""The append-only flow store: partitioned Parquet, selection of hours, the hour index and its rivals."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce
from operator import and_, or_

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowengine.functions.scalars import start_time
from flowengine.operators.ipset import LANES, _bit


@dataclass(frozen=True)
class Layout:
    """Partition columns, outermost first, and the columns rows are sorted by inside a file."""

    keys: tuple[str, ...] = ("flow_type", "flow_date", "flow_hour")
    cluster: tuple[str, ...] = ("sensor", "start_ms")
    codec: str = "zstd"
    rows_per_file: int = 20_000_000
    rows_per_task: int = 5_000_000


#: One file for each category, hour and sensor: for feeds whose sensors fill files of their own within an hour.
SENSOR_FILES = Layout(("flow_type", "flow_date", "flow_hour", "sensor"), ("start_ms",))


def with_partitions(flows: DataFrame) -> DataFrame:
    """Adds flow_date and flow_hour of the flow's start, whose hour decides the file, late or not."""
    start = start_time("start_ms")
    return flows.withColumn("flow_date", F.date_format(start, "yyyy-MM-dd")).withColumn("flow_hour", F.hour(start))


def deal(packed: DataFrame, layout: Layout) -> DataFrame:
    """Rows shuffled to their partitions and sorted there; a partition of more than `rows_per_task` rows is dealt to several tasks."""
    keys, part, parts = [F.col(k) for k in layout.keys], "_deal_part", "_deal_parts"
    # Counted first; busy partitions are few, all rows divided by rows_per_task at most.
    busy = packed.groupBy(*[k.alias(f"_deal_{i}") for i, k in enumerate(keys)]).agg(F.ceil(F.count(F.lit(1)) / layout.rows_per_task).cast("int").alias(parts)).where(F.col(parts) > 1)
    same = [k.eqNullSafe(F.col(f"_deal_{i}")) for i, k in enumerate(keys)]
    salted = packed.join(F.broadcast(busy), reduce(and_, same), "left")
    salted = salted.select(*packed.columns, F.coalesce(F.pmod(F.xxhash64(*packed.columns), F.col(parts)), F.lit(0)).alias(part))
    # A stated number keeps adaptive execution from putting many small partitions, that is many files, into one task.
    width = int(packed.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    order = [*layout.keys, *[c for c in layout.cluster if c not in layout.keys]]
    return salted.repartition(width, *keys, F.col(part)).sortWithinPartitions(*order).drop(part)


def write_store(packed: DataFrame, path: str, layout: Layout = Layout(), mode: str = "append") -> None:
    """One shuffle to the partitions, a file each, several for busy ones. Rows are written once."""
    ready = packed if set(layout.keys) <= set(packed.columns) else with_partitions(packed)
    options = {"compression": layout.codec, "maxRecordsPerFile": str(layout.rows_per_file)}
    deal(ready, layout).write.mode(mode).options(**options).partitionBy(*layout.keys).parquet(path)


def open_store(
    spark: SparkSession, path: str, types: list[str] | None = None, start: str | None = None, end: str | None = None, hours: list[int] | None = None, sensors: list[int] | None = None, files: list[str] | None = None
) -> DataFrame:
    """Flows of the chosen types, dates (start to end, both included), hours and sensors, or of named files."""
    df = spark.read.option("basePath", path).parquet(*files) if files else spark.read.parquet(path)
    if types is not None:
        df = df.where(F.col("flow_type").isin(*types))
    if start is not None:
        df = df.where(F.col("flow_date") >= F.lit(start).cast(df.schema["flow_date"].dataType))
    if end is not None:
        df = df.where(F.col("flow_date") <= F.lit(end).cast(df.schema["flow_date"].dataType))
    if hours is not None:
        df = df.where(F.col("flow_hour").isin(*hours))
    return df if sensors is None else df.where(F.col("sensor").isin(*sensors))


def build_hour_index(packed: DataFrame, keys: tuple[str, ...] = ("flow_type", "flow_date", "flow_hour")) -> DataFrame:
    """Address sets of the sources and destinations of each partition: (keys, side, block24, w0..w3), one pass.

    Bits are OR-ed, so indexing a partition's late flows again does no harm."""
    both = packed.select(*keys, F.explode(F.array(F.struct(F.lit("src").alias("side"), F.col("src_ip").alias("ip")), F.struct(F.lit("dst").alias("side"), F.col("dst_ip").alias("ip")))).alias("x"))
    ip = F.col("x.ip")
    rows = both.where("x.ip is not null").select(*keys, F.col("x.side").alias("side"), F.shiftright(ip, 8).cast("int").alias("block24"), F.shiftright(ip.bitwiseAND(255), 6).alias("lane"), _bit(ip).alias("bit"))
    zero = F.lit(0).cast("long")
    return rows.groupBy(*keys, "side", "block24").agg(*[F.coalesce(F.bit_or(F.when(F.col("lane") == i, F.col("bit"))), zero).alias(w) for i, w in enumerate(LANES)])


def hit_hours(index: DataFrame, probe: DataFrame, side: str = "any", keys: tuple[str, ...] = ("flow_type", "flow_date", "flow_hour")) -> DataFrame:
    """Partitions whose index shares a member with the probe set."""
    wanted = probe.groupBy("block24").agg(*[F.bit_or(w).alias(f"_{w}") for w in LANES])
    rows = index if side == "any" else index.where(F.col("side") == side)
    common = reduce(or_, [F.col(w).bitwiseAND(F.col(f"_{w}")) != 0 for w in LANES])
    return rows.join(wanted, "block24").where(common).select(*keys).distinct()


def prune_hours(store: DataFrame, index: DataFrame, probe: DataFrame, side: str = "any", most: int = 20_000) -> DataFrame:
    """`store` limited to partitions that can hold a member of the probe set.

    The keys come to the driver as literals, because a computed join side does not prune Parquet partitions; there are
    at most hours x types of them. With more than `most` the store is returned as it is: pruning would not pay."""
    keys = hit_hours(index, probe, side).limit(most + 1).collect()
    if len(keys) > most:
        return store
    by_type: dict[str, dict[str, list[int]]] = {}
    for r in keys:
        by_type.setdefault(r["flow_type"], {}).setdefault(str(r["flow_date"]), []).append(r["flow_hour"])
    if not by_type:
        return store.where(F.lit(False))
    date = F.col("flow_date").cast("string")
    tests = []
    for kind, dates in by_type.items():
        # Dates with equal hours share a test, so that the condition stays short.
        groups: dict[tuple[int, ...], list[str]] = {}
        for d, hours in dates.items():
            groups.setdefault(tuple(sorted(hours)), []).append(d)
        for hours, ds in groups.items():
            tests.append((F.col("flow_type") == kind) & date.isin(*ds) & F.col("flow_hour").isin(*hours))
    return store.where(reduce(or_, tests))


def files_touched(df: DataFrame) -> int:
    """Files that a scan really reads (inputFiles ignores partition filters)."""
    return df.select(F.col("_metadata.file_path")).distinct().count()


def write_clustered(flows: DataFrame, path: str, key: str, files: int = 16, codec: str = "zstd") -> None:
    """Rival: another full copy, ordered by one field, for min/max skipping."""
    flows.repartitionByRange(files, key).sortWithinPartitions(key).write.mode("overwrite").option("compression", codec).parquet(path)


def build_value_index(stored: DataFrame, column: str) -> DataFrame:
    """Rival: which files hold a value (value, file)."""
    return stored.select(F.col(column).alias("value"), F.col("_metadata.file_path").alias("file")).distinct()


def read_by_index(spark: SparkSession, path: str, index: DataFrame, column: str, values: list[int], most: int = 20_000) -> DataFrame:
    """Flows with one of the values, from the files that the index names."""
    files = [r.file for r in index.where(F.col("value").isin(*values)).select("file").distinct().limit(most + 1).collect()]
    stored = spark.read.parquet(path)
    if len(files) > most:
        return stored.where(F.col(column).isin(*values))
    if not files:
        return stored.where(F.lit(False))
    return spark.read.option("basePath", path).parquet(*files).where(F.col(column).isin(*values))


def compact(spark: SparkSession, path: str, kind: str, date: str, hour: int, out: str, layout: Layout = Layout()) -> None:
    """Rewrite one closed hour's small files as one sorted file below `out`."""
    rows = open_store(spark, path, [kind], date, date, [hour]).coalesce(1).sortWithinPartitions(*layout.cluster)
    rows.write.mode("append").option("compression", layout.codec).partitionBy(*layout.keys).parquet(out)


def retention_days(bytes_per_flow: float, flows_per_day: float, budget_bytes: float, copies: int = 1) -> float:
    """Days of flows that a budget holds, with `copies` full copies of the data."""
    return budget_bytes / (bytes_per_flow * flows_per_day * copies)
