"""Operators on cubes: construction, exact queries, models, model-side queries, measures."""
