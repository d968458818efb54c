"""Weights, samplers, baselines, measures and the relational operators around them."""
