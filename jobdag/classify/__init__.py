"""Heuristic labels of jobs, templates and edges."""
