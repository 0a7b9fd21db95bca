"""Table reads and sinks."""
