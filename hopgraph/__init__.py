"""hopgraph: many k-hop reachability queries at once, as Spark plans."""
