"""Duplicate-detection test data from historical snapshots: generation, scores, versions, customisation, evaluation."""
