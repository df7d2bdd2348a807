"""Fixtures, experiment workloads and the query registry."""
