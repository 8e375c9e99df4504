"""Iceberg cells of pattern cuboids over sequence data, on Spark."""
