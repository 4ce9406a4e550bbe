"""Inputs, layouts on disk, connectors and sinks."""
