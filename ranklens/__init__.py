"""ranklens: discovery of the ranking queries behind a short list, on Spark."""
