"""Physical steps on mappings, and the relational operators around them."""
