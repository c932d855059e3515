"""Streams of events: windows, state, and patterns kept up to date."""
