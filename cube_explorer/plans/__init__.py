"""Rewrites on specifications, before Catalyst sees a plan."""
