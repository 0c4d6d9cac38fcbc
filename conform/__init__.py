"""Conformance of time series with value and speed limits, as Spark plans."""
