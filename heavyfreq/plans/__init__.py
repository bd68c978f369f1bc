"""Bounds, measures and experiment workloads."""
