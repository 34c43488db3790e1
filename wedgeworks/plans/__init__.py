"""Plans of a run, its rounds, and what they cost."""
