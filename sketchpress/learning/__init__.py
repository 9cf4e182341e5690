"""Learning on many workers whose gradients travel as sketches."""
