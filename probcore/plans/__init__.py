"""Derived graphs, experiment workloads, choice of plan, and reference SQL."""
