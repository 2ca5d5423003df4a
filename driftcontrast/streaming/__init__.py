"""The engine on Structured Streaming."""
