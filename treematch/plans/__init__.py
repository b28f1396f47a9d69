"""Patterns, their parser and the choice of a method."""
