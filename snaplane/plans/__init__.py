"""Evolving graphs, snapshot plans, and the lane graphs that algorithms run on."""
