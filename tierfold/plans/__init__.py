"""Whole runs made of operators, and the cost simulator."""
