"""functions of ranklens."""
