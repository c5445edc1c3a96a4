"""Queries, pruning, planning, the engine, the advisor and costs."""
