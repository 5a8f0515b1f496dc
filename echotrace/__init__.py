"""Content-reuse analytics on Spark: shingles, duplicate clusters, link reachability, log-driven reuse, lineage."""
