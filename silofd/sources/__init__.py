"""Siloed relations and their sources and sinks."""
