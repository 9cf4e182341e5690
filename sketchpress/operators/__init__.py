"""Sketches, their compression, queries, measures and bounds, as transformations of DataFrames."""
