"""Streams over the events and the documents."""
