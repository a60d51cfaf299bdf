"""Named queries, their oracle SQL, and the experiment workloads."""
