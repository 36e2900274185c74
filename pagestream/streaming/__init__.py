"""The continuous extractor on Structured Streaming."""
