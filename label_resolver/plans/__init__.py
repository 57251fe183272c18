"""Composed plans: resolution end to end, and the experiment workloads."""
