"""Measures as Column and Python forms, and distribution tails."""
