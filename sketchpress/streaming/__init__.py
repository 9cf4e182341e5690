"""Sketches of event streams, period by period."""
