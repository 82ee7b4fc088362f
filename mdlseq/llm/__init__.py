"""Operators of a training-data pipeline: sharding, scans, filters, near duplicates, packing, token counts."""
