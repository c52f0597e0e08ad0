"""lang of the reachability engine."""
