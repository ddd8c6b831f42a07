"""Live sessions and usage counts with Structured Streaming."""
