"""Tables and the cubes defined on them; sinks."""
