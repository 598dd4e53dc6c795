"""Operators of a training-data pipeline: mixing, language, toxicity, quality, duplicates, audio, vectors, shards, tokens."""
