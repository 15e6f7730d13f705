"""Weakly supervised concept alignment on Spark."""
