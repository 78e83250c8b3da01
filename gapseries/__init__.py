"""Convergence queries over episodic series, written for Spark."""
