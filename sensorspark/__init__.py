"""Sensor-data quality, provenance, sequence patterns and estimation on Spark."""
