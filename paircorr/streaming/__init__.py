"""The methods over Structured Streaming sources."""
