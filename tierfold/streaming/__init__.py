"""The streaming front door: recipes that arrive over time."""
