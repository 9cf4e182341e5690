"""Sketches over DataFrames, compressed by letting each counter join one of a few nearby clusters."""
