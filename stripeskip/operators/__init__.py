"""Layout, collecting, assignment, packing, indexes and baselines."""
