"""Detection operators: neighbour counts, routing, local detectors, the single-pass and two-pass jobs."""
