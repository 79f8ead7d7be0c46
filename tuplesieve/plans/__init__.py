"""Plans made on the driver: index specifications, sizes, cutoffs, predicates."""
