"""The exact geometry kernel and the engine that runs one query in one task."""
