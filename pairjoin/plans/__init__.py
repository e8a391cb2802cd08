"""Options, round state, in-task kernels and workload plans."""
