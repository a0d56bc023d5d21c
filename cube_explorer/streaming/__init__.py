"""Visit logs as streams."""
