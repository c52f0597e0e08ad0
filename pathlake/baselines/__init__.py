"""baselines of the reachability engine."""
