"""Registered queries with their SQL oracles, and the experiment workloads."""
