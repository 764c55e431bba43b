"""Load forecasting and outlier detection for streams of device readings, on Spark."""
