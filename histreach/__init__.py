"""Historical reachability over evolving graphs, on DataFrames."""
