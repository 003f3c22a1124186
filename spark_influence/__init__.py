"""Influence maximisation on Spark: graphs, diffusion, reverse-reachable sampling, seed selection, solvers and measures."""
