"""Batch operators: slots, history, weights, forecasts, medians, outliers, measures."""
