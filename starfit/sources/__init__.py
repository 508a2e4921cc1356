"""Reading, writing, the given tables as stars, and synthesis."""
