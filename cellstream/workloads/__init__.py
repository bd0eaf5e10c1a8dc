"""The experiment workloads, as sheets over the given tables."""
