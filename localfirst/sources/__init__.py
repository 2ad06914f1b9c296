"""Scans, bulk loads and sinks."""
