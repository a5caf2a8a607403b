"""FD status over streams."""
