"""Graphs as DataFrames of edges."""
