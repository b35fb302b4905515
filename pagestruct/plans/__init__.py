"""Named queries of the method, its variants, baselines, measures and workloads."""
