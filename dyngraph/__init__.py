"""Dynamic interaction-network analytics written for Spark."""
