"""Readings from the given tables, from CSV feeds and as streams."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.columns import floor_div, wall_seconds
from ..schema import CSV_READING, READING_COLUMNS


def _reading(df: DataFrame, seq: Column, t: Column, house: Column, household: Column, plug: Column, load: Column, *more: Column) -> DataFrame:
    cols = [seq.cast("long").alias("seq"), t.cast("long").alias("t"), F.timestamp_seconds(t).alias("ts"), house.cast("long").alias("house_id"), household.cast("long").alias("household_id"), plug.cast("long").alias("plug_id"), load.cast("double").alias("load"), F.round(load * 100).cast("long").alias("load_c")]
    return df.select(*cols, *more)


def house_by_modulo(user: Column, houses: int) -> Column:
    return F.pmod(user, F.lit(houses).cast("long"))


def house_by_log2(user: Column, houses: int) -> Column:
    """House sizes that double: stands in for very unequal houses."""
    return F.floor(F.log2(user + F.lit(1)))


def readings_from_events(spark: SparkSession, sf_dir: str, houses: int = 10, house_of=house_by_modulo) -> DataFrame:
    """The event table as readings of plugs (users) in households and houses."""
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    user = F.col("user_id")
    return _reading(events, F.col("event_id"), wall_seconds(F.col("ts")), house_of(user, houses), F.pmod(floor_div(user, houses), F.lit(3)), user, F.col("value"))


def readings_with_work(readings: DataFrame) -> DataFrame:
    """Adds work: the running sum of load per plug, as a meter shows it (in hundredths: work_c)."""
    order = Window.partitionBy("plug_id").orderBy("t", "seq").rowsBetween(Window.unboundedPreceding, 0)
    return readings.withColumn("work_c", F.sum("load_c").over(order))


def readings_from_lineitem(spark: SparkSession, sf_dir: str, load: str = "l_quantity", peer: bool = False) -> DataFrame:
    """Shipments as readings: plug is the supplier, household its nation, house its region; whole days, many ties."""
    lines = spark.read.parquet(f"{sf_dir}/lineitem.parquet")
    suppliers = spark.read.parquet(f"{sf_dir}/supplier.parquet").select("s_suppkey", "s_nationkey")
    nations = spark.read.parquet(f"{sf_dir}/nation.parquet").select("n_nationkey", "n_regionkey")
    joined = lines.join(suppliers, lines["l_suppkey"] == suppliers["s_suppkey"]).join(nations, F.col("s_nationkey") == F.col("n_nationkey"))
    if peer:
        parts = spark.read.parquet(f"{sf_dir}/part.parquet").select("p_partkey", "p_brand")
        joined = joined.join(parts, joined["l_partkey"] == parts["p_partkey"])
    seq = F.col("l_orderkey").cast("long") * 8 + F.col("l_linenumber")
    t = F.unix_date(F.col("l_shipdate").cast("date")).cast("long") * 86400
    more = [F.col("p_brand").alias("peer")] if peer else []
    plug = F.col("l_partkey") if peer else F.col("l_suppkey")
    return _reading(joined, seq, t, F.col("n_regionkey"), F.col("s_nationkey"), plug, F.col(load), *more)


def readings_from_orders(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders as readings: plug is the customer, house and household its nation."""
    orders = spark.read.parquet(f"{sf_dir}/orders.parquet").select("o_orderkey", "o_custkey", "o_orderdate", "o_totalprice")
    customers = spark.read.parquet(f"{sf_dir}/customer.parquet").select("c_custkey", "c_nationkey")
    joined = orders.join(customers, F.col("o_custkey") == F.col("c_custkey"))
    t = F.unix_date(F.col("o_orderdate").cast("date")).cast("long") * 86400
    return _reading(joined, F.col("o_orderkey"), t, F.col("c_nationkey"), F.col("c_nationkey"), F.col("o_custkey"), F.col("o_totalprice"))


def seasonal(readings: DataFrame, slot_s: int = 7200, shift_day: int = 15) -> DataFrame:
    """Readings with a planted shape of the day, and from a day of the month on a higher level in even houses, in whole hundredths."""
    per_day = 86400 // slot_s
    phase = F.pmod(floor_div(F.col("t"), slot_s), F.lit(per_day))
    first = F.lit(1704067200)
    level = F.when((F.col("t") >= first + (shift_day - 1) * 86400) & (F.col("house_id") % 2 == 0), 1500).otherwise(0)
    wave = F.round(1000 * F.sin(phase * (2 * 3.141592653589793 / per_day))).cast("long")
    load_c = (floor_div(F.col("load_c"), 10) + 2000 + wave + level).cast("long")
    return readings.withColumn("load_c", load_c).withColumn("load", F.col("load_c") / 100.0)


def parsed_csv(text: DataFrame) -> DataFrame:
    """Readings of a CSV frame read with CSV_READING; malformed lines are left out (see malformed_lines)."""
    return text.where(F.col("malformed").isNull()).select("seq", "t", F.timestamp_seconds("t").alias("ts"), "house_id", "household_id", "plug_id", "load", F.round(F.col("load") * 100).cast("long").alias("load_c"))


def read_csv(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.schema(CSV_READING).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "malformed").csv(path)


def malformed_lines(text: DataFrame) -> DataFrame:
    return text.where(F.col("malformed").isNotNull()).select("malformed")


def stream_parquet(spark: SparkSession, path: str, schema, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(path)


def stream_csv(spark: SparkSession, path: str, files_per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(CSV_READING).option("maxFilesPerTrigger", files_per_trigger).option("mode", "PERMISSIVE").option("columnNameOfCorruptRecord", "malformed").csv(path)


def stream_rate(spark: SparkSession, rows_per_second: int, plugs: int = 2125, houses: int = 40) -> DataFrame:
    """A made feed at a fixed rate, for latency runs without files."""
    rate = spark.readStream.format("rate").option("rowsPerSecond", rows_per_second).load()
    plug = F.pmod(F.col("value"), F.lit(plugs))
    load = F.round(F.pmod(F.xxhash64("value"), F.lit(40000)) / 100.0, 2)
    return rate.select(F.col("value").alias("seq"), F.unix_seconds("timestamp").alias("t"), F.col("timestamp").alias("ts"), F.pmod(plug, F.lit(houses)).alias("house_id"), F.pmod(floor_div(plug, houses), F.lit(3)).alias("household_id"), plug.alias("plug_id"), load.alias("load"), F.round(load * 100).cast("long").alias("load_c"))


def cluster_by_house(readings: DataFrame, n: int | None = None) -> DataFrame:
    """Readings dealt by house: later groupings of a house's units need no shuffle of their own."""
    return readings.repartition(n, "house_id") if n else readings.repartition("house_id")


def only_houses(readings: DataFrame, first: int) -> DataFrame:
    """Readings of the first houses, for sweeps over the number of houses."""
    return readings.where(F.col("house_id") < first).select(*READING_COLUMNS)
