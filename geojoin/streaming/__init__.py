"""Weights over streams."""
