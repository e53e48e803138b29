"""Plans: the join cascade and its configurations, search, baselines, reports, workloads and relational queries."""
