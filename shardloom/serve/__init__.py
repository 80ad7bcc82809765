"""Serving neighbour queries from shards: plans, fan-out, traffic, suggestions, models."""
