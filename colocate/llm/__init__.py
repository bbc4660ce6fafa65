"""Operators of a training-data pipeline: deduplication, quality, toxicity, licences, sharding, formatting, tokenising."""
