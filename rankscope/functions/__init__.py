"""Scores, rankers and quality measures as column expressions."""
