"""Batch operators around the ranked queries, each with its SQL."""
