"""plans of the reachability engine."""
