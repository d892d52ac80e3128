"""Column functions: intervals, adaptive parameters, draws, prefix sums."""
