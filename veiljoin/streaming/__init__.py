"""Continuous forms over the event stream."""
