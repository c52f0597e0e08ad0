"""functions of the reachability engine."""
