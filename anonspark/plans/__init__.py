"""Plan builders: space partitioning, fused pipelines, experiment workloads."""
