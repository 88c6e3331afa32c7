"""Placement plans: made by sampling, saved, and used by jobs."""
