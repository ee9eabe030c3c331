"""Run-aware inverted indexes and corpus operators on Spark."""
