"""Programs as trees, their prefixes, combination rules, hit matching and the rewriter."""
