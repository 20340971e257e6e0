"""Value-guided scheduling: scores, scenarios, a trace-driven simulator and its measures."""
