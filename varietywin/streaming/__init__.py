"""Searches and tile statistics over event streams."""
