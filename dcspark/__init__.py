"""Discovery and verification of denial constraints on Spark."""
