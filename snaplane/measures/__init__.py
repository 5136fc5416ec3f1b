"""Cost, similarity, structure and equivalence measures."""
