"""Searches, index building, measures and the relational operators around them."""
