"""Methods and their parts: overlay, distances, pairs of edges, fixed and free radius, baselines."""
