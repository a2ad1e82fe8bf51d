"""Experiment workloads as single plans."""
