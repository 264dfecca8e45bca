"""Staging, strategy choice and the contexts of the experiment workloads."""
