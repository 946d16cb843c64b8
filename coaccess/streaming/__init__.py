"""Online training and event windows over Structured Streaming."""
