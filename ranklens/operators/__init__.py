"""operators of ranklens."""
