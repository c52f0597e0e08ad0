"""sources of the reachability engine."""
