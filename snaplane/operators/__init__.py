"""Algorithms over all lanes at once, and relational operators over their results."""
