"""Schemas of readings and results. Loads are also kept in whole hundredths, whose sums don't depend on order."""

from pyspark.sql import types as T

READING = T.StructType([
    T.StructField("seq", T.LongType()),
    T.StructField("t", T.LongType()),
    T.StructField("ts", T.TimestampType()),
    T.StructField("house_id", T.LongType()),
    T.StructField("household_id", T.LongType()),
    T.StructField("plug_id", T.LongType()),
    T.StructField("load", T.DoubleType()),
    T.StructField("load_c", T.LongType()),
])
READING_COLUMNS = READING.fieldNames()

CSV_READING = "seq long, t long, house_id long, household_id long, plug_id long, load double, malformed string"
FORECAST_COLUMNS = ["house_id", "household_id", "plug_id", "slice_s", "issued_at", "target_slot", "ca", "hm", "hist_n", "w", "pl", "is_empty"]
OUTLIER_COLUMNS = ["window_s", "t", "house_id", "n_out", "n_plugs", "pct"]

#: slot lengths of the forecasts, and window lengths of the outliers, in seconds
SLICES = (60, 300, 900, 3600, 7200)
WINDOWS = (3600, 86400)
TICK_S = 30
DAY_S = 86400
