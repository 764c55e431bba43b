"""Named queries, their SQL, and experiment workloads."""
