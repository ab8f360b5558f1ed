"""Tuning formulas, the planner that applies them, and measures of what joins do."""
