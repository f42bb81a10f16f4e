"""Graph pattern queries with cost-based planning and interval-index reachability on Spark."""
