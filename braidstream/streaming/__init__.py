"""Incremental micro-batch executor and native Structured Streaming operators."""
