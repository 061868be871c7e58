"""streaming of ranklens."""
