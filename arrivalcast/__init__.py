"""Workload forecasting on Spark: from a raw log of SQL statements to forecasts of how many of each kind arrive."""
