"""Triangle listing under a memory bound, written for Spark."""
