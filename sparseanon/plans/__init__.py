"""The catalogue of queries with their SQL, and the experiment workloads."""
