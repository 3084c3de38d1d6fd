"""Whole plans: the superstep runner, learning, workloads and the relational catalogue."""
