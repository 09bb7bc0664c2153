"""Planning: strategy choice, statistics and plan checks."""
