"""Encoding, bucket keys, the index, searches, measures and applications, all on DataFrames."""
