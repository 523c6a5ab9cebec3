"""Patch locating on Spark: tiling, features, word histograms, sign hashing, multi-index search, votes."""
