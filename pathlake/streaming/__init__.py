"""streaming of the reachability engine."""
