"""Given tables, evolving graphs derived from them, other inputs, and sinks."""
