"""Loop drivers, sample-size bounds, solvers, baselines and experiment workloads."""
