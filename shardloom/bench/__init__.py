"""Experiment workloads."""
