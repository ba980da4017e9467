"""Maintenance of many GROUP BY views over a star schema, on Spark DataFrames."""
