"""Series sources and sinks."""
