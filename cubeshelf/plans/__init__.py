"""Lattices, selection of views and what their structure guarantees: metadata only."""
