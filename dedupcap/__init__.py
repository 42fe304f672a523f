"""Capacity sketches for deduplicated data, written for Spark."""
