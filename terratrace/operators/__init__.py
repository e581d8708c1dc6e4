"""Operators on maps, profiles and paths."""
