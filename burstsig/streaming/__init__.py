"""The ingest side on Structured Streaming."""
