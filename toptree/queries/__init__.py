"""Registered queries: the experiment workloads on the given tables, and the operators around them."""
