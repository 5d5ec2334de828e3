"""segspark."""
