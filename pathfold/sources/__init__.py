"""Edge relations from tables, files and streams, and their sinks."""
