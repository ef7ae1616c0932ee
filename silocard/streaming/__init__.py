"""Distinct counting over streams of events."""
