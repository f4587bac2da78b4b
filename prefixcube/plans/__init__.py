"""Lattice planning, cost measures and experiment workloads."""
