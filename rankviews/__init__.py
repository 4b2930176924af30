"""Ranked queries answered from ranked views, as Spark plans steered by a small driver-side controller."""
