"""Layouts, sparse and dense products, normalisation, sampling, baselines."""
