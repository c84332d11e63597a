"""Graph programs, partitioners, measures and the relational operators around them."""
