"""Groups kept up to date over Structured Streaming."""
