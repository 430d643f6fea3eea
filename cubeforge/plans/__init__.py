"""Merge searches, baselines, theory checks and experiments."""
