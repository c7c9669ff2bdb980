"""Operators on cubes and streams of rows."""
