"""Cost model and strategy choice."""
