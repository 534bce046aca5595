"""Counters and the single-process reference used to check plans."""
