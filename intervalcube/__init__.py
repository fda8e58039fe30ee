"""Lossless interval cubes on Spark: compressed data cubes, their baselines and their measures."""
