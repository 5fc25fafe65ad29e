"""The experiment workloads, and the queries the driver runs."""
