"""Distributed operators on points: scans that assign and sum moments, curves, objectives, measures."""
