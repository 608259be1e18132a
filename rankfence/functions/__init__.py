"""Pure functions: selection in memory, rank arithmetic, cost models, planning."""
