"""Reading the given tables, cube specifications over them, and sinks."""
