"""Physical programs for grouped aggregation and the relational operators around them."""
