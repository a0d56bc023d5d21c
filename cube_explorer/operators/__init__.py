"""Operators on cubes, models and profiles."""
