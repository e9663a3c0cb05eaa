"""Draws, distances, reducers, miners, baselines and measures."""
