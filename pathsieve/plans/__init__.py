"""Whole queries and experiment workloads."""
