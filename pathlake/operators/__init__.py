"""operators of the reachability engine."""
