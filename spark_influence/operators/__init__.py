"""Diffusion, sampling, coverage, exact checks, related graph operations, measures and relational helpers."""
