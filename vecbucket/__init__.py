"""Bucket hashing of near vectors on Spark."""
