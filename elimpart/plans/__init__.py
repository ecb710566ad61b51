"""Whole partitioning plans and the experiment workloads."""
