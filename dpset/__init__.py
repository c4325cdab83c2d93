"""Incremental differentially private release of set-valued data on Spark."""
