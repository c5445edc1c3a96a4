"""Refinement, index, matching, baselines and ordinary relational operators."""
