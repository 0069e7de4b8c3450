"""Alignment, missing blocks, sign vectors, centroid decomposition, recovery, baselines and measures."""
