"""Streaming ingest of trees."""
