"""Graph methods on pair tables: semirings, closure, propagation, components."""
