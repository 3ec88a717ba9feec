"""Whole runs: epochs, training, recovery, experiment workloads."""
