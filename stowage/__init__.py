"""Backup-storage characterisation on Spark: fleet metrics, dedup at any unit, cache studies."""
