"""Percentage aggregation over multidimensional data, planned for Spark."""
