"""Driver-visible queries with their SQL, and the experiment workloads."""
