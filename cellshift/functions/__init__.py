"""Column builders: lattice geometry, measure summaries and bounds, constraints."""
