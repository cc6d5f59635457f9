"""Batch deduplication, garbage collection and tiered placement of backups in cloud object storage, on Spark."""
