"""Index builds, searches, baselines, measures and experiment workloads."""
