"""plans of ranklens."""
