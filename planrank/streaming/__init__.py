"""Feeds of offers."""
