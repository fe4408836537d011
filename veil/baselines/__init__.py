"""Schemes and systems to compare with."""
