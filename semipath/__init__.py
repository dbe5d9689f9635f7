"""Semiring-annotated path provenance on Spark DataFrames."""
