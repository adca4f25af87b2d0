"""Channel reachability and influence on interaction networks, written for Spark."""
