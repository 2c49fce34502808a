"""Cube descriptions, access plans, cost counters, accuracy measures and workloads."""
