"""Costs, traces and checks."""
