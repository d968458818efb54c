"""Sampling of multi-way equi-joins over data that lies at several sites."""
