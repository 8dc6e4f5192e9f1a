"""Plans as trees, rewrite rules, and the search for shortest rule sequences."""
