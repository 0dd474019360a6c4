"""Similarity of trajectories on Spark: exact measures, learned embeddings, search and clustering."""
