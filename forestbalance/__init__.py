"""Dynamic load balancing of hierarchical, adaptively growing data on Spark."""
