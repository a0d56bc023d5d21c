"""Cube exploration that adapts to what its user already knows."""
