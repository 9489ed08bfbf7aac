"""End-to-end runs, cost measures and experiment workloads."""
