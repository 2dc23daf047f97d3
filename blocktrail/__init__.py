"""Spark-native ingestion, hierarchical block index and selective retrieval over append-only streams."""

__version__ = "0.1.0"
