"""sources of ranklens."""
