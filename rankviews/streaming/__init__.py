"""Upkeep of ranked views and windowed ranks on streams."""
